from __future__ import annotations

import base64
import collections
import hashlib
import itertools
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankfence.llm import op01_suffix, op02_pieces, op03_quality, op04_mixing, op05_toxicity, op06_exact_dedup, op07_topk, op08_packing, op09_token_counts, op10_minhash
from rankfence.llm.bpe import SPLIT_PATTERN, ByteTokenizer, pieces
from rankfence.llm.components import components
from rankfence.llm.labelled import Sample
from rankfence.llm.queries import TOKENIZERS

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, texts, sources=None):
    rows = [(i, t, None, sources[i] if sources else "a", 0) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def corpus(spark, tiny):
    return spark.read.parquet(f"{tiny}/documents.parquet")


@pytest.fixture(scope="module")
def texts(corpus):
    return {r["doc_id"]: r["text"] for r in corpus.collect()}


#: Nulls, blanks, repeated rows, a long text, and columns whose names the operators use themselves.
@pytest.fixture(scope="module")
def odd(spark):
    long_text = " ".join(f"w{i % 97}x{i}" for i in range(3000))
    rows = [(1, None), (2, ""), (3, " \t\n"), (4, "a b c d e f"), (4, "a b c d e f"), (5, "a  b c d e f"), (6, long_text), (7, long_text + " z"), (None, "a b c d e f"), (8, "x" * 5000), (9, "\x00é 🙂")]
    wide = "doc_id long, text string, source string, size long, copies long, digest string, band long, id long, score double, tokens string, v int"
    return spark.createDataFrame([(*r, None, 1, 2, "d", 3, 4, 0.5, "t", 6) for r in rows], wide)


# --- 1 ----------------------------------------------------------------------------------------


def windows_covered(data, length):
    seen = collections.Counter(t[p : p + length] for t in data for p in range(len(t) - length + 1))
    out = []
    for t in data:
        cover = np.zeros(len(t) + 1, dtype=int)
        for p in range(len(t) - length + 1):
            if seen[t[p : p + length]] > 1:
                cover[p] += 1
                cover[p + length] -= 1
        out.append(np.cumsum(cover)[: len(t)] > 0)
    return out


def windows_removed(rows, length, shorter):
    data = [(t or "").encode() for _, t in rows]
    out = []
    for (i, _), t, gone, passage in zip(rows, data, windows_covered(data, length), windows_covered(data, shorter), strict=True):
        spans = int(np.sum(gone & ~np.r_[False, gone[:-1]]))
        kept = bytes(np.frombuffer(t, dtype=np.uint8)[~gone])
        out.append((i, len(t), int(gone.sum()), spans, int(passage.sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize(("hot", "shorter"), [(2048, 45), (1, 45), (3, 60), (2, 30)])
def test_repeats_match_brute_force(spark, hot, shorter):
    rng = random.Random(hot)
    base = "".join(rng.choice("abcdefgh é") for _ in range(900))
    rows = [base[rng.randint(0, 300) : rng.randint(400, 900)] + "".join(rng.choice("xyz") for _ in range(rng.randint(0, 90))) for _ in range(25)]
    rows += [base, base, None, "", "q" * 300, base[:50] * 6]
    found = op01_suffix.remove_repeats(documents(spark, rows), 60, shorter, anchor_bytes=16, bucket_bytes=4096, hot_regions=hot)
    assert sorted((tuple(r)[:6] for r in found.collect()), key=str) == windows_removed(list(enumerate(rows)), 60, shorter)


@pytest.mark.parametrize("hot", [op01_suffix.HOT_REGIONS, 2])
def test_repeats_of_the_contract_match_brute_force(spark, hot):
    """At 400 bytes: copies, passages around 300 and 400 bytes in many texts, one text that repeats itself."""
    rng = random.Random(11)
    prose = lambda n: " ".join("".join(rng.choice("abcdeéfg") for _ in range(rng.randint(2, 9))) for _ in range(n))
    shared = prose(140)
    rows = [prose(rng.randint(0, 60)) + " " + shared[rng.randint(0, 200) : rng.randint(0, 200) + rng.choice([250, 330, 398, 399, 400, 401, 600])] + " " + prose(rng.randint(0, 60)) for _ in range(40)]
    rows += [rows[0], rows[0], prose(90) * 3, shared, None, ""]
    found = op01_suffix.remove_repeats(documents(spark, rows), hot_regions=hot)
    assert sorted((tuple(r)[:6] for r in found.collect()), key=str) == windows_removed(list(enumerate(rows)), 400, 300)


def test_long_texts_are_cut_with_overlap(monkeypatch):
    monkeypatch.setattr(op01_suffix, "PIECE", 500)
    rng = random.Random(5)
    text = bytes(rng.choice(b"abc") for _ in range(2600))
    whole = [x.tolist() for x in op01_suffix.cut_regions([text], (30, 50), 8)]
    found = [[] for _ in range(6)]
    for pieces_, _, offsets, starts in op01_suffix._pieces([text], 50):
        part = op01_suffix.cut_regions(pieces_, (30, 50), 8, starts)
        for k, values in enumerate((part[0], part[1] + offsets[0], *part[2:])):
            found[k] += values.tolist()
    at = lambda rows: [(s + k, a) for s, w, a in zip(rows[1], rows[2], rows[3], strict=True) for k in range(w)]
    assert at(found) == at(whole) and len(found[0]) > len(whole[0])


def test_repeats_of_odd_rows(spark, odd):
    found = op01_suffix.remove_repeats(odd)
    rows = {r["doc_id"]: r for r in found.collect()}
    assert found.count() == 11 and rows[1]["n_bytes"] == rows[2]["n_bytes"] == 0
    assert 0 < rows[6]["n_bytes"] == rows[6]["n_removed"] and rows[7]["n_bytes"] - rows[7]["n_removed"] == 2 and rows[8]["n_removed"] == 5000
    assert rows[None]["n_removed"] == 0 and op01_suffix.remove_repeats(odd.limit(0)).count() == 0


@pytest.mark.parametrize("seed", range(30))
def test_expansion_finds_repeated_windows(seed):
    rng = random.Random(seed)
    length, letters = rng.choice([1, 2, 3, 6]), rng.choice([b"ab", b"abc", bytes(range(256))])
    lengths = (max(1, length - rng.randint(0, 2)), length)
    base = bytes(rng.choice(letters) for _ in range(40))
    regions = []
    for _ in range(rng.randint(1, 7)):
        a = rng.randint(0, 39)
        regions.append(base[a : a + rng.randint(0, 25)] + bytes(rng.choice(letters) for _ in range(rng.randint(0, 8))))
    weights = np.array([rng.randint(1, 2) for _ in regions])
    starts = np.array([rng.randint(0, len(r)) for r in regions])
    for k, size in enumerate(lengths):
        seen = collections.Counter()
        for r, w, most in zip(regions, weights, starts, strict=True):
            for p in range(min(most, len(r) - size + 1)):
                seen[r[p : p + size]] += w
        expected = [[p for p in range(min(most, len(r) - size + 1)) if seen[r[p : p + size]] > 1] for r, most in zip(regions, starts, strict=True)]
        owner, start = op01_suffix.repeated_windows(regions, starts, weights, lengths)[k]
        assert [start[owner == i].tolist() for i in range(len(regions))] == expected


# --- 2 ----------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def vocabulary():
    return op02_pieces.Vocabulary.load(f"{TOKENIZERS}/piece_bpe_32k.model")


def test_pieces_equal_the_library(vocabulary, texts):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=f"{TOKENIZERS}/piece_bpe_32k.model")
    rows = ["", "a", " a", "  a  b ", "   ", "a\nb\n\n", "日本語 é 🙂\t", "\x00a", "a\x00b" * 60, "x" * 500, "ab" * 300, "日本語" * 90, "the" * 200 + "é\x00" * 80, "▁x a▁b", "<s> <0x0A> </s>", *list(texts.values())[:120]]
    ids, bounds = op02_pieces.encode(rows, vocabulary)
    for i, text in enumerate(rows):
        own = ids[bounds[i] : bounds[i + 1]].tolist()
        assert own == model.encode(text)
        assert op02_pieces.decode(own, vocabulary) == model.decode(own)


def test_best_path_beats_every_other_path():
    pieces_ = ["▁", "a", "b", "ab", "▁a", "ba", "bb", "aab"]
    scores = [-3.0, -2.0, -2.5, -2.2, -2.9, -2.1, -4.0, -3.3]
    known = op02_pieces.Vocabulary(["<unk>", *pieces_], [0.0, *scores], [False] + [True] * 8, [], 0, merges=False)
    with pytest.raises(ValueError):
        op02_pieces.Vocabulary(["<unk>", "x" * 256], [0.0, 1.0], [False, True], [], 0)
    table = dict(zip((p.encode() for p in pieces_), scores, strict=True))

    def best(data: bytes) -> float:
        return 0.0 if not data else max((table[data[:n]] + best(data[n:]) for n in range(1, len(data) + 1) if data[:n] in table), default=-1e9)

    for unit in ("▁ab", "▁aabba", "▁bbab"):
        ids, sizes = op02_pieces.relax_best_path([unit.encode()], known)
        assert sizes.tolist() == [len(ids)] and abs(sum(known.scores[i] for i in ids) - best(unit.encode())) < 1e-9


def test_encoding_round_trip(spark, vocabulary, odd, corpus):
    found = op02_pieces.encode_documents(odd, vocabulary, keep=("source",))
    assert found.count() == 11 and found.where("not round_trip").count() == 0
    assert found.where("doc_id in (1, 2)").agg(F.sum("n_tokens")).first()[0] == 0
    encoded = op02_pieces.encode_documents(corpus, vocabulary)
    back = op02_pieces.decode_documents(encoded, vocabulary).join(corpus.select("doc_id", F.col("text").alias("was")), "doc_id")
    assert back.where("text <> was").count() == 0
    assert op02_pieces.encode_documents(corpus.limit(0), vocabulary).count() == 0


# --- 3 and 5 ----------------------------------------------------------------------------------


def area(scores, labels):
    one, zero = scores[labels == 1], scores[labels == 0]
    return np.mean([(zero < s).mean() + 0.5 * (zero == s).mean() for s in one])


@pytest.mark.parametrize(("module", "column", "modulus", "held", "least"), [(op03_quality, "quality", 5, 0, 0.97), (op05_toxicity, "toxic", 3, 1, 0.75)])
def test_classifiers_on_held_out_rows(spark, module, column, modulus, held, least):
    folder = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/labels.parquet")
    scored = module.score(docs, module.fit(docs, labels, per_class=600))
    rows = scored.join(labels, "doc_id").toPandas()
    out = np.array([zlib.crc32(str(i).encode()) % modulus == held for i in rows["doc_id"]])
    assert (rows["held_out"].to_numpy() == out).all()
    assert rows["score"].between(0, 1).all() and (rows["predicted"] == (rows["score"] >= module.THRESHOLD)).all()
    assert area(rows["score"].to_numpy()[out], rows[column].to_numpy()[out]) > least
    assert scored.count() == docs.count()


@pytest.mark.parametrize("module", [op03_quality, op05_toxicity])
def test_classifiers_on_odd_rows(spark, module, odd, corpus):
    labels = spark.createDataFrame([(i, i % 2, i % 2) for i in range(10)], "doc_id long, quality int, toxic int")
    model = module.fit(corpus, labels)
    rows = module.score(odd, model).collect()
    assert len(rows) == 11 and all(0 <= r["score"] <= 1 for r in rows)
    empty = module.fit(corpus, labels.limit(0))
    assert module.score(odd.limit(0), empty).count() == 0 and module.score(odd, empty).count() == 11


def babble(seed, rows, words):
    """Texts of made-up words; `words` are put into the texts in turn, one each."""
    rng = np.random.default_rng(seed)
    syllables = ["ban", "do", "ser", "mi", "tal", "ko", "ren", "fu", "lis", "pa", "ger", "no", "vil", "ta", "wem", "hu"]
    out = []
    for i in range(rows):
        text = ["".join(rng.choice(syllables, rng.integers(1, 4))) for _ in range(30)]
        if words:
            text[int(rng.integers(30))] = words[i // 2 % len(words)]
        out.append(" ".join(text).encode())
    return out


def test_toxic_dictionary_is_not_a_capped_list():
    rng = np.random.default_rng(3)
    insults = sorted({"z" + "".join(rng.choice(list("cjqxy"), 5)) for _ in range(110)})[:100]
    toxic, plain = babble(1, 1200, insults), babble(2, 1200, [])
    model = op05_toxicity.train(Sample(toxic + plain, [1] * 1200 + [0] * 1200), 0.5)
    assert sum(w[:5].encode() in model.toxic for w in insults) > 60
    assert any(p[:12] in model.ordinary for p in plain)


def test_one_short_insult_counts():
    insults = ["jerk", "zany", "crud", "quax"]
    toxic, plain = babble(4, 600, insults), babble(5, 600, [])
    model = op05_toxicity.train(Sample(toxic + plain, [1] * 600 + [0] * 600), 0.5)
    found, clean = (model.scorer()(babble(seed, 200, w)) >= op05_toxicity.THRESHOLD for seed, w in ((6, insults), (7, [])))
    assert found.mean() > 0.6 and clean.mean() < 0.1


def test_accepted_keeps_columns(spark, corpus, tiny):
    kept = op03_quality.accepted(corpus, spark.read.parquet(f"{tiny}/labels.parquet"))
    assert kept.columns == corpus.columns and 0.8 * corpus.count() < kept.count() <= corpus.count()


# --- 4 ----------------------------------------------------------------------------------------


def fair_targets(sizes):
    """Targets by sharing the excess again until none is above."""
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: i % 3 + 1 for i, s in enumerate(order)}
    target, capped = {}, set()
    while True:
        free = [s for s in order if s not in capped]
        left = sum(sizes.values()) - sum(3 * sizes[s] for s in capped)
        target = {s: 3 * sizes[s] for s in capped} | {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if target[s] > 3 * sizes[s]}
        if not over:
            return target
        capped |= over


def test_mixing_targets(spark):
    rng = random.Random(1)
    sources = [rng.choice(["s1", "S2", "é", None, "b", "hot", "hot", "hot"]) for _ in range(400)]
    rows = ["w " * rng.randint(0, 60) for _ in range(400)]
    docs = documents(spark, rows, sources)
    found = op04_mixing.repetitions(docs, keep=("source",)).collect()
    sizes = collections.Counter()
    for s, t in zip(sources, rows, strict=True):
        sizes[s] += len(WORD.findall(t))
    target, taken = fair_targets(dict(sizes)), collections.Counter()
    for r in found:
        assert abs(r["target"] - target[r["source"]]) < 1e-6 and r["source_size"] == sizes[r["source"]]
        assert r["taken"] == r["size"] * r["copies"] <= 3 * r["size"]
        taken[r["source"]] += r["taken"]
    # One Bernoulli copy a document: five deviations of their sum.
    for source in sizes:
        rate = target[source] / sizes[source]
        spread = sum(len(WORD.findall(t)) ** 2 for s, t in zip(sources, rows, strict=True) if s == source) * (rate % 1) * (1 - rate % 1)
        assert abs(taken[source] - target[source]) <= 5 * spread**0.5 + 1e-6
    mixed = op04_mixing.mix(docs)
    assert mixed.columns == docs.columns and mixed.count() == sum(r["copies"] for r in found)


def test_mixing_odd_rows(spark, odd):
    assert op04_mixing.repetitions(odd).count() == 11
    assert op04_mixing.mix(odd).columns == odd.columns
    assert op04_mixing.repetitions(odd.limit(0)).count() == 0
    assert op04_mixing.repetitions(documents(spark, [None, ""])).agg(F.sum("taken")).first()[0] == 0


# --- 6 ----------------------------------------------------------------------------------------


def test_perfect_index_fills_every_slot(spark):
    rows = spark.range(3000).select(F.unhex(F.sha2(F.col("id").cast("string"), 256)).alias("digest"), F.col("id").alias("winner"), F.col("id").alias("winner_row"), F.lit(1).cast("long").alias("group_size"))
    index, shards = op06_exact_dedup.build_index(rows, 500)
    assert shards == 6
    for shard in range(shards):
        own = index.where(F.col("shard") == shard).collect()
        assert sorted(r["slot"] for r in own) == list(range(len(own))) and {r["shard_size"] for r in own} == {len(own)}
    strangers = spark.range(5000, 5400).select(F.unhex(F.sha2(F.col("id").cast("string"), 256)).alias("digest"))
    assert op06_exact_dedup.look_up(strangers, index, shards, 500).where("member").count() == 0
    found = op06_exact_dedup.look_up(rows.select("digest"), index, shards, 500)
    assert found.join(rows.select("digest", F.col("winner").alias("own")), "digest").where("member and winner = own").count() == 3000


def test_exact_dedup(spark, odd):
    rows = {r["doc_id"]: r for r in op06_exact_dedup.exact_dedup(odd).where("doc_id is not null").collect()}
    assert rows[1]["keep_id"] == rows[2]["keep_id"] == rows[3]["keep_id"] == 3  # the most code points
    assert rows[4]["keep_id"] == 5 and rows[5]["group_size"] == 4
    kept = op06_exact_dedup.without_repeats(odd)
    assert sorted(r["doc_id"] for r in kept.collect()) == [3, 5, 6, 7, 8, 9] and kept.columns == odd.columns
    assert op06_exact_dedup.exact_dedup(odd.limit(0)).count() == 0


def test_exact_dedup_against_history(spark):
    history, fresh = documents(spark, ["old one", "old two"]), spark.createDataFrame([(10, "oldone", None, "a", 0), (11, "new", None, "a", 0), (12, "ne w", None, "a", 0)], SCHEMA)
    rows = {r["doc_id"]: r for r in op06_exact_dedup.exact_dedup(fresh, history).collect()}
    assert rows[10]["known"] and rows[10]["keep_id"] == 0 and not rows[10]["kept"]
    assert rows[11]["keep_id"] == rows[12]["keep_id"] == 12 and rows[12]["kept"] and not rows[11]["known"]


# --- 7 ----------------------------------------------------------------------------------------


def test_top_k_equals_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(300)] + [(300, None), (301, [1.0, None]), (302, [float("nan")] * 8), (303, [1.0, 2.0]), (304, [0.5, 1.0]), (305, []), (307, [float("inf")] * 8)]
    rows += [(400 + i, rows[0][1]) for i in range(30)] + [(450, []), (500, [1e12] * 8), (550, [1e12] * 8)]
    table = spark.createDataFrame([(*r, 1, 2) for r in rows], "vec_id long, embedding array<double>, query long, row int")
    whole = op07_topk.integer_vectors(table)
    vectors = {r["vec_id"]: np.array(r["vector"], dtype=np.int64) for r in whole.collect()}
    assert not {300, 301, 302, 307} & vectors.keys() and {303, 305, 500} <= vectors.keys()
    del vectors[500], vectors[550]  # these two fit, their product does not
    small = whole.where("vec_id < 500")
    monkeypatch.setattr(op07_topk, "HELD", 50)
    found = collections.defaultdict(list)
    for r in op07_topk.top_k(small.where("vec_id % 50 = 0 or vec_id = 303"), small, 5, query_block=4).orderBy("query_id", "rank").collect():
        found[r["query_id"]].append((r["vec_id"], r["score"]))
    for q in [i for i in vectors if i % 50 == 0 or i == 303]:
        scored = sorted(((-int(vectors[q] @ v), i) for i, v in vectors.items() if i != q and len(v) == len(vectors[q])))
        assert found[q] == [(i, -s) for s, i in scored[:5]]
    assert op07_topk.top_k(small.limit(0), small).count() == 0 and op07_topk.top_k(small, small.limit(0)).count() == 0
    with pytest.raises(Exception, match="does not fit 64 bits"):
        op07_topk.top_k(whole.where("vec_id = 500"), whole).collect()
    with pytest.raises(Exception, match="does not fit 64 bits"):
        op07_topk.integer_vectors(spark.createDataFrame([(1, [1e300])], "vec_id long, embedding array<double>")).collect()


def test_top_k_counts_repeated_rows(spark):
    whole = spark.createDataFrame([(1, [3, 1]), (2, [2, 2]), (2, [2, 2]), (3, [1, 0])], "vec_id long, vector array<long>")
    found = [(r["vec_id"], r["score"]) for r in op07_topk.top_k(whole.where("vec_id = 1"), whole, 2).orderBy("rank").collect()]
    assert found == [(2, 8), (2, 8)]


def test_bounds_hold():
    rng = np.random.default_rng(12)
    vectors, queries = rng.integers(-(1 << 40), 1 << 40, (200, 6)), rng.integers(-500, 500, (20, 6))
    upper, lower = op07_topk.Cells.of(vectors).bounds(queries.astype(np.float64))
    exact = queries @ vectors.T
    assert (lower <= exact).all() and (exact <= upper).all() and ((upper - lower) < 0.3 * (np.abs(queries).sum(axis=1) * (1 << 41))[:, None]).all()


# --- 8 and 9 ----------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def tokenizer():
    return ByteTokenizer.load(f"{TOKENIZERS}/byte_bpe_50k.tiktoken")


def test_cut_texts_have_the_same_tokens(tokenizer):
    rng = random.Random(3)
    text = "".join(rng.choice(["ab", " ", " c", "\n", "  ", "é", "7"]) for _ in range(3000))
    assert "".join(pieces(text, 200)) == text
    parts = pieces(text, 200)
    assert len(parts) > 5 and sum(len(tokenizer.encode(p)) for p in parts) == len(tokenizer.encode(text))
    assert tokenizer.decode(tokenizer.encode(text)) == text.encode()
    assert len(tokenizer.encode(" " * 400_000)) > 0


@pytest.mark.parametrize("seed", range(20))
def test_best_fit(seed):
    rng = random.Random(seed)
    length = rng.choice([1, 3, 8, 64])
    sizes = np.array([rng.randint(1, length) for _ in range(rng.randint(0, 60))], dtype=int)
    rows = op08_packing.best_fit_decreasing(sizes, length)
    assert sorted(p for r in rows for p in r) == list(range(len(sizes)))
    room: list[int] = []
    for size in sorted(sizes.tolist(), reverse=True):
        fitting = [r for r in room if r >= size]
        room.remove(min(fitting)) if fitting else None
        room.append((min(fitting) if fitting else length) - size)
    assert sorted(length - int(sizes[r].sum()) for r in rows) == sorted(room)


def test_packing_loses_nothing(spark, tokenizer, odd, tmp_path):
    packed = op08_packing.pack(odd, tokenizer, row_length=64, window_tokens=2000)
    tokens = collections.defaultdict(list)
    for r in packed.collect():
        assert len(r["input_ids"]) == 64 and r["cu_seqlens"][-1] == r["n_tokens"] and r["position_resets"] == r["cu_seqlens"][:-1]
        assert set(r["input_ids"][r["n_tokens"] :]) <= {op08_packing.PAD_ID}
        for k, (doc, offset) in enumerate(zip(r["doc_ids"], r["doc_offsets"], strict=True)):
            tokens[doc].append((offset, r["input_ids"][r["cu_seqlens"][k] : r["cu_seqlens"][k + 1]]))
        positions = op08_packing.position_ids(np.array(r["cu_seqlens"]), 64)
        assert all(positions[p] == 0 for p in r["position_resets"])
    for r in odd.where("doc_id is null or doc_id <> 4").collect():
        whole = [t for _, part in sorted(tokens[r["doc_id"]]) for t in part]
        assert whole == tokenizer.encode(r["text"] or "").tolist()
    assert {tuple(part) for _, part in tokens[4]} == {tuple(tokenizer.encode("a b c d e f").tolist())} and len(tokens[4]) == 2
    op08_packing.write_packs(packed, str(tmp_path / "packs"))
    back = op08_packing.read_packs(spark.read.parquet(str(tmp_path / "packs")))
    shown = lambda frame: sorted(tuple(map(str, r)) for r in frame.select("pack_id", "input_ids", "cu_seqlens", "position_resets").collect())
    assert shown(back) == shown(packed) == shown(op08_packing.pack(odd, tokenizer, row_length=64, window_tokens=2000))
    parts = sorted((r["doc_id"] or -1, r["offset"], r["ids"]) for r in op08_packing.segments(packed).collect())
    assert parts == sorted((d or -1, o, list(t)) for d, own in tokens.items() for o, t in own)
    none = op08_packing.pack(odd.limit(0), tokenizer)
    assert none.count() == 0
    op08_packing.write_packs(none, str(tmp_path / "none"))
    assert spark.read.parquet(str(tmp_path / "none")).count() == 0


def test_section_counts(spark, tokenizer, odd):
    given = lambda sizes: (np.cumsum(sizes) - sizes, np.cumsum(sizes))
    assert [x.tolist() if hasattr(x, "tolist") else x for x in op09_token_counts.attribute(*given([2, 3, 4]), np.array([0, 3]), 9)] == [[1, 2], 1]
    assert op09_token_counts.attribute(*given([2, 2]), np.array([0, 3]), 4)[0].tolist() == [2, 0]  # equal halves: the first
    assert op09_token_counts.attribute(*given([2, 2]), np.array([0, 3]), 4, "last")[0].tolist() == [1, 1]
    for r in op09_token_counts.section_counts(odd, tokenizer).collect():
        assert sum(r["section_tokens"]) == r["n_tokens"] and len(r["section_tokens"]) == r["n_sections"]
    row = op09_token_counts.section_counts(documents(spark, ["one two\nthree\n"]), tokenizer).first()
    assert row["n_sections"] == 2
    assert op09_token_counts.section_counts(odd.limit(0), tokenizer).count() == 0


def counted_by_hand(text, tokenizer, rule):
    """Tokens of each line, character by character."""
    line_of, line = [], 0
    for c in text:
        line_of.append(line)
        line += c == "\n"
    where = [i for i, c in enumerate(text) for _ in c.encode()]
    counts, crossing, at = [0] * (max(line_of, default=-1) + 1), 0, 0
    for size in tokenizer.sizes()[tokenizer.encode(text)].tolist():
        lines = [line_of[i] for i in sorted(set(where[at : at + size]))]
        at += size
        crossing += lines[0] != lines[-1]
        chosen = {"first": lines[0], "last": lines[-1], "most": max(dict.fromkeys(lines), key=lines.count)}[rule]
        counts[chosen] += 1
    return counts, crossing


@pytest.mark.parametrize("rule", op09_token_counts.RULES)
def test_section_counts_match_a_count_by_hand(spark, tokenizer, texts, rule):
    rng = random.Random(rule)
    rows = ["".join(rng.choice(["a", " ", "\n", "\n\n", "é", "🙂", "日本", " the", "  ", "\n\n\n x"]) for _ in range(rng.randint(0, 80))) for _ in range(60)]
    rows += [*list(texts.values())[:60], "\n", "\n\n\n\n", "é\né", None]
    found = {r["doc_id"]: r for r in op09_token_counts.section_counts(documents(spark, rows), tokenizer, rule=rule).collect()}
    for i, text in enumerate(rows):
        counts, crossing = counted_by_hand(text or "", tokenizer, rule)
        assert (found[i]["section_tokens"], found[i]["n_crossing"]) == (counts, crossing)


def test_tokenizer_file_is_what_it_says():
    with open(f"{TOKENIZERS}/byte_bpe_50k.tiktoken", "rb") as source:
        assert all(len(base64.b64decode(line.split()[0])) for line in itertools.islice(source, 50))


def test_long_texts_are_cut_between_words():
    from rankfence.llm.common import short_pieces

    rng = random.Random(9)
    rows = [" ".join(rng.choice(["ab", "c\td", "x" * 90]) for _ in range(300)).encode(), b"y" * 500, b"", b"one two"]
    parts, owner = short_pieces(rows, 100)
    for i, row in enumerate(rows):
        own = [p for p, o in zip(parts, owner.tolist(), strict=True) if o == i]
        assert b" ".join(own).split() == row.split()
    assert len(parts) > 50 and short_pieces(rows, 10**6)[0] is rows


# --- 10 ---------------------------------------------------------------------------------------


def groups(rows):
    sets = {}
    for i, text in rows:
        lowered = re.sub("[A-Z]", lambda m: m.group().lower(), text or "")
        words = WORD.findall(lowered)
        sets[i] = frozenset(tuple(words[k : k + 5]) for k in range(len(words) - 4)) if len(words) >= 5 else frozenset([tuple(words)] if words else [])
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), root(i)) for i in sets}


@pytest.mark.parametrize("blocks", [{}, {"block_rows": 4, "block_shingles": 900, "task_shingles": 3000}])
def test_near_duplicates_match_brute_force(spark, texts, blocks):
    rng = random.Random(4)
    base = [f"w{rng.randint(0, 400)}" for _ in range(150)]
    rows = dict(texts)
    for k in range(150):  # a family whose members are linked through some and not through others
        words = list(base)
        for _ in range(rng.choice([1, 2, 3, 5, 8, 12])):
            words[rng.randint(0, 149)] = f"x{rng.randint(0, 10**6)}"
        rows[10_000 + k] = " ".join(words)
    rows |= {20_000: None, 20_001: "", 20_002: " ", 20_003: "One two", 20_004: "one  two\n", 20_005: "a b c d e", 20_006: "A B C D E"}
    frame = spark.createDataFrame([(i, t, None, "a", 0) for i, t in rows.items()], SCHEMA)
    found = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in op10_minhash.near_duplicates(frame, **blocks).collect()}
    assert found == groups(list(rows.items()))


def test_near_duplicates_of_odd_rows(spark, odd):
    rows = op10_minhash.near_duplicates(odd).collect()
    assert len(rows) == 11
    by = {r["doc_id"]: r for r in rows}
    assert by[5]["component_id"] == 4 and by[7]["component_id"] == 6 and by[1]["kept"] and by[None]["component_id"] is None
    assert op10_minhash.without_near_duplicates(odd).columns == odd.columns
    assert op10_minhash.near_duplicates(odd.limit(0)).count() == 0


def test_blocks_find_every_link():
    rng = np.random.default_rng(6)
    sets = [np.unique(rng.integers(0, 12, rng.integers(1, 12))).astype(np.int64) for _ in range(40)]
    common = op10_minhash.shared_counts(sets[:15], sets[15:], columns=4)
    assert all(common[i, j] == len(np.intersect1d(sets[i], sets[15 + j])) for i in range(15) for j in range(25))


def test_signature_estimates_similarity():
    rng = np.random.default_rng(8)
    a = rng.integers(0, 1 << 62, 800, dtype=np.uint64)
    b = np.concatenate([a[:640], rng.integers(0, 1 << 62, 160, dtype=np.uint64)])
    same = (op10_minhash.signature(a) == op10_minhash.signature(b)).mean()
    assert abs(same - 640 / 960) < 0.15


def test_components(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, 101), (103, 101), (200, 200)]
    found = {r["id"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert found == {i: 0 for i in range(61)} | {100: 100, 101: 100, 103: 100}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


@pytest.mark.parametrize("text", ["ab" * 400, "ab\n" * 300, "ab  cd" * 200, "abc123" * 200, "x  \n\n  y" * 150])
def test_parts_give_the_tokens_of_the_whole(text):
    import tiktoken

    encoder = tiktoken.Encoding("t", pat_str=SPLIT_PATTERN, mergeable_ranks={bytes([i]): i for i in range(256)} | {b"ab": 256, b"abab": 257, b"\n\n": 258, b"  ": 259, b"abababab": 260}, special_tokens={})
    parts = [t for p in pieces(text, 101) for t in encoder.encode_ordinary(p)]
    assert parts == encoder.encode_ordinary(text)
