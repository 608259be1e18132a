"""Sampling, merging, fences and what is built on them."""
