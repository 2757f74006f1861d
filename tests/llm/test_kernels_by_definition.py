"""Batch kernels held against plain versions written from their definitions."""

import collections
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from conftest_llm import odd_texts
from coverspark.llm import fingerprints, langid, mixing, quality

M = (1 << 64) - 1
ODD = 0x9E3779B97F4A7C15


def mix(h):
    h = ((h ^ h >> 30) * 0xBF58476D1CE4E5B9) & M
    h = ((h ^ h >> 27) * 0x94D049BB133111EB) & M
    return h ^ h >> 31


def words_of(text):
    return (text or "").encode("utf-8").lower().split()


def word_hash(w):
    return mix(sum((b + 1) * pow(ODD, k + 1, 1 << 64) for k, b in enumerate(w)) & M)


SOME = [t for t in odd_texts() if t is None or len(t) < 3000] + ["a b c d", "a b c d e", "a a a a a a", "one two three four five six seven eight nine ten " * 30]


def test_fingerprints_by_definition():
    for t, got in zip(SOME, fingerprints.packed([b" ".join(words_of(t)) for t in SOME])):
        h = [word_hash(w) for w in words_of(t)]
        shingles = [h[k : k + 5] for k in range(max(len(h) - 4, 1))] if h else []
        bins = {}
        for s in shingles:
            x = 0
            for w in [*s, *[0] * (5 - len(s))]:
                x = (x * ODD + w) & M
            x = mix(x)
            bins[x >> 56] = min(x, bins.get(x >> 56, M))
        want = []
        for b in range(fingerprints.BINS):
            donor, attempt = b, 0
            while bins and donor not in bins:
                attempt += 1
                donor = mix((b * 0xD6E8FEB86659FD93 + attempt) & M) % fingerprints.BINS
            want.append(bins[donor] & 255 if bins else 0)
        assert got.tolist() == want, repr(t)


def test_statistics_by_definition():
    groups = quality._GROUPS
    for t, got in zip(SOME, quality.statistics(SOME)):
        raw, w = (t or "").encode(), words_of(t)
        if not raw:
            assert not got.any()
            continue
        lines = raw.split(b"\n")
        share = {g: sum(b in own for b in raw) / len(raw) for g, own in groups.items()}
        want = {"log_bytes": math.log1p(len(raw)), "log_words": math.log1p(len(w)), "log_lines": math.log1p(len(lines)), **share, "distinct_lines": len(set(lines)) / len(lines), "line_words": len(w) / len(lines)}
        want |= dict.fromkeys(["word_mean", "word_std", "word_max", "distinct_words", "top_word", "twice_in_a_row", "distinct_pairs", "sign_end"], 0.0)
        if w:
            size, n = [len(x) for x in w], collections.Counter(w)
            want |= {"word_mean": np.mean(size), "word_std": np.std(size), "word_max": max(size), "distinct_words": len(n) / len(w), "top_word": max(n.values()) / len(w)}
            pairs = [*zip(w, w[1:])]
            want |= {"twice_in_a_row": sum(a == b for a, b in pairs) / len(pairs), "distinct_pairs": len(set(pairs)) / len(pairs)} if pairs else {"distinct_pairs": 1.0}
            want["sign_end"] = sum(x[-1] in groups["sign"] + groups["exclaim"] + groups["bar"] for x in w) / len(w)
        assert dict(zip(quality.FEATURES, got)) == pytest.approx(want), repr(t)


def test_code_lengths_by_definition():
    rng = random.Random(41)
    rows = [("".join(rng.choice("abcab é") for _ in range(rng.randrange(60))), lang) for lang in ("x", "y", "z") for _ in range(8)] + [("ccc", "x"), ("", "y"), ("éé", "z")]
    model = langid.fit(rows)
    asked = ["", "a", "abc", "abcabcabc", "é ", "never seen ~", "ccccc", "b" * 40]
    got = model.code_lengths([t.encode() for t in asked])
    used = {b for t, _ in rows for b in t.lower().encode()}
    for j, lang in enumerate(model.languages):
        counts = collections.defaultdict(collections.Counter)
        for t, own in rows:
            if own == lang:
                s = [None] * langid.ORDER + [*t.lower().encode()]
                for k in range(langid.ORDER, len(s)):
                    for n in range(langid.ORDER + 1):
                        counts[tuple(s[k - n : k])][s[k]] += 1

        def shares(context):
            """The probability of each byte after a context: followers by their counts, the rest by the shorter context, followers excluded."""
            lower = shares(context[1:]) if context else [1 / 256] * 256
            seen = counts.get(tuple(context))
            if not seen:
                return lower
            total, kinds = sum(seen.values()), len(seen)
            rest = sum(p for b, p in enumerate(lower) if b not in seen)
            room = kinds if rest > 0 else 0
            return [seen[b] / (total + room) if b in seen else kinds / (total + kinds) * lower[b] / rest for b in range(256)]

        for i, t in enumerate(asked):
            s = [None] * langid.ORDER + [*t.encode()]
            past = [b if b in used else None for b in s]  # in a context, a byte that no training text holds is as the beginning of a text
            bits = sum(-math.log2(shares(tuple(past[k - langid.ORDER : k]))[s[k]]) for k in range(langid.ORDER, len(s)))
            assert got[i, j] == pytest.approx(bits, rel=1e-4, abs=1e-3), (lang, t)


def test_training_positions_tile_the_demand(spark):
    """The cumulative demand at a document's first position is the words before it on its tape and half its own."""
    rng = random.Random(42)
    rows = [(k, " ".join(["w"] * rng.randrange(1, 40)), rng.choice(["a", "b", "b", "b", "b", "b", "c", "c", "c", "c"])) for k in range(400)]
    plan = [r.asDict() for r in mixing.plan(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()]
    sizes = {s: sum(len(t.split()) for _, t, own in rows if own == s) for s in "abc"}
    assert sum({r["source"]: r["target"] for r in plan}.values()) == pytest.approx(sum(sizes.values()))
    for s, (first, last) in {"a": (1.5, 0.5), "b": (1.0, 1.0), "c": (0.5, 1.5)}.items():
        own = [r for r in plan if r["source"] == s]
        assert own[0]["source_size"] == sizes[s]
        if own[0]["target"] < sizes[s]:
            continue  # fillers stand anywhere among the first positions
        before = 0
        for r in sorted(own, key=lambda r: r["positions"][0]):
            x = r["positions"][0]
            assert r["target"] * (first * x + (last - first) * x * x / 2) == pytest.approx(before + r["size"] / 2, abs=1e-6)
            before += r["size"]
    assert any(r["target"] >= r["source_size"] for r in plan)
    assert abs(sum(r["taken"] for r in plan) - sum(sizes.values())) <= 3
