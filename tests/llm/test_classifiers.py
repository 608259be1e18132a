"""The classifiers' scores against plain recounts, and their independence of how texts are cut and grouped."""

from __future__ import annotations

import math
import random

import numpy as np
import pytest
import zstandard

from rankfence.llm import common, op03_quality, op05_toxicity


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(2)
    words = ["ab", "the", "é", "la la", "x" * 9, "y" * 230, "no no no", "\t", "  ", "\n"]
    return [" ".join(rng.choice(words) for _ in range(rng.randint(0, 300))).encode() for _ in range(25)] + [b"", b" ", b"w" * 2000, b"  lead and trail   "]


@pytest.fixture(scope="module")
def quality():
    rng = np.random.default_rng(4)
    return op03_quality.QualityModel(rng.normal(size=1 << op03_quality.BUCKET_BITS).astype(np.float32), 0.25)


def plain_quality(model, text):
    bucket = lambda h: int(h) >> (64 - op03_quality.BUCKET_BITS)
    found, words = [], text.split()
    for w in words:
        data = np.frombuffer(w, dtype=np.uint8)
        found.append(bucket(common.span_hash(common.prefix_hash(data), np.array([0]), np.array([len(w)]))[0]))
    found += [op03_quality._AGAIN_BUCKET for a, b in zip(words, words[1:], strict=False) if a == b]
    padded = bytes(32 if c in b" \t\n\x0b\x0c\r" else c for c in b" " + text + b" ")
    for n in op03_quality.GRAMS:
        for i in range(len(padded) - n + 1):
            if 32 not in padded[i + 1 : i + n - 1]:
                found.append(bucket((int.from_bytes(padded[i : i + n], "big") + n) * 0x9E3779B97F4A7C15 % (1 << 64)))
    mean = sum(float(model.weight[b]) for b in found) / max(1, len(found))
    return 1 / (1 + math.exp(-(model.bias + mean)))


def test_quality_score_is_the_mean_of_all_features(quality, rows):
    assert np.allclose(quality.score(rows), [plain_quality(quality, t) for t in rows], atol=1e-9)


def test_quality_score_does_not_depend_on_the_cut(quality, rows, monkeypatch):
    whole = quality.score(rows)
    monkeypatch.setattr(op03_quality, "short_pieces", lambda t: common.short_pieces(t, 40))
    assert np.allclose(quality.score(rows), whole, atol=1e-12)


def plain_windows(text, size=op05_toxicity.WINDOW):
    folded = bytes(32 if c in b" \t\n\x0b\x0c\r" else c + 32 if 65 <= c <= 90 else c for c in text)
    starts, i = [], 0
    while i < len(folded):
        if folded[i] == 32:
            i += 1
            continue
        j = i
        while j < len(folded) and folded[j] != 32:
            j += 1
        starts += range(i, j, 4 * size)
        i = j
    first = {}
    for s in starts:
        first.setdefault(s // size, s)
    at = sorted(first.values())
    padded = b" " + folded
    return [padded[a : (at[k + 1] if k + 1 < len(at) else len(padded))] for k, a in enumerate(at)]


def test_windows_match_a_plain_cut(rows):
    found, doc = op05_toxicity.windows(rows)
    assert [[w for w, d in zip(found, doc, strict=True) if d == i] for i in range(len(rows))] == [plain_windows(t) for t in rows]


@pytest.mark.parametrize("most", [60, 200, 1000])
def test_windows_do_not_depend_on_the_cut(rows, most):
    parts, owner, offset = op05_toxicity.stretch_pieces(rows, most=most)
    found, part = op05_toxicity.windows(parts, offsets=offset)
    assert len(parts) > len(rows) and [[w for w, p in zip(found, part, strict=True) if owner[p] == i] for i in range(len(rows))] == [plain_windows(t) for t in rows]


def test_toxicity_score_is_the_calibrated_saving(rows):
    model = op05_toxicity.ToxicityModel(b"the quick brown fox jumps" * 9, b"la la no no no la la xxxx" * 9, (0.7, 1.1), -2.0, floor=1)
    parameters = zstandard.ZstdCompressionParameters.from_level(op05_toxicity.LEVEL, write_content_size=False, write_checksum=False, write_dict_id=False)
    size = lambda content, piece: len(zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(content + op05_toxicity.CARRIER, dict_type=zstandard.DICT_TYPE_RAWCONTENT), compression_params=parameters).compress(op05_toxicity.CARRIER + piece))
    expected = []
    for text in rows[:10]:
        saved = [max(0, size(model.ordinary, w) - size(model.toxic, w) - 1) for w in plain_windows(text)]
        evidence = (sum(saved) / max(1, len(saved)), math.log1p(max(saved, default=0)))
        expected.append(1 / (1 + math.exp(2.0 - 0.7 * evidence[0] - 1.1 * evidence[1])))
    score = model.scorer()
    assert np.allclose(score(rows[:10]), expected, atol=1e-9)
    assert np.allclose(score(rows), [float(score([t])[0]) for t in rows], atol=1e-12)
