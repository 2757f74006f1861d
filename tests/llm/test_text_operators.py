import collections
import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from conftest_llm import LOWER, SPACE, odd_texts
from coverspark.llm import components, embeddings, fingerprints, langid, licenses, linededup, mixing, neardup, pieces, quality, simhash, textkernels, tokenids
from coverspark.llm.queries import tokenizer_path
from coverspark.operators import joins


def brute_simhash(t):
    w = SPACE.findall((t or "").translate(LOWER))
    s = [" ".join(w[i : i + 4]) for i in range(max(len(w) - 3, 1))] if w else []
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def groups(items, near):
    root = {k: k for k in items}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in items:
        for b in items:
            if a < b and near(a, b):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {k: find(k) for k in items}


def test_hashes_of_slices():
    rng = np.random.default_rng(1)
    buf = rng.integers(0, 256, 3000, dtype=np.uint8)
    start, size = rng.integers(0, 2700, 800), rng.integers(0, 300, 800)
    got = textkernels.xxh64_slices(buf, start, size)
    assert [int(x) for x in got] == [xxhash.xxh64_intdigest(buf[s : s + n].tobytes(), 42) for s, n in zip(start, size)]


def test_simhash_against_brute_force(spark, odd):
    texts = odd_texts()
    assert [int(x) for x in simhash.simhash64(texts)] == [brute_simhash(t) for t in texts]
    got = simhash.near_duplicates(odd).filter("doc_id is not null").collect()
    fp = {r["doc_id"]: r["fp"] & (2**64 - 1) for r in got}
    want = groups(sorted(fp), lambda a, b: bin(fp[a] ^ fp[b]).count("1") <= 4)
    assert {r["doc_id"]: r["component_id"] for r in got} == want
    assert len(got) == odd.filter("doc_id is not null").count()


def test_all_pairs_within_the_radius_are_found_once(spark):
    rng = random.Random(2)
    base = [rng.getrandbits(64) for _ in range(60)]
    fps = set(base)
    for b in base:
        for d in (1, 2, 3, 4, 5):
            x = b
            for k in rng.sample(range(64), d):
                x ^= 1 << k
            fps.add(x)
    fps |= {0, 1, 2**63, 2**64 - 1, (2**64 - 1) ^ (1 << 63)}
    got = [tuple(r) for r in simhash.near_links(spark.createDataFrame([(x,) for x in signed(fps)], "fp long")).collect()]
    want = {(a, b) for a in signed(fps) for b in signed(fps) if a < b and bin((a ^ b) & (2**64 - 1)).count("1") <= 4}
    assert set(got) == want and len(got) == len(want)


def signed(fps):
    return [x - 2**64 if x >> 63 else x for x in fps]


def test_links_through_points_connect_what_pairs_connect(spark):
    rng = random.Random(4)
    for radius in (2, 3, 4):
        fps = {rng.getrandbits(64) for _ in range(12)}
        for b in [*fps]:
            for _ in range(12):
                x = b
                for k in rng.sample(range(10), rng.randrange(1, 7)):
                    x ^= 1 << (6 * k)
                fps.add(x)
        frame = spark.createDataFrame([(x,) for x in signed(fps)], "fp long")
        want = groups(sorted(signed(fps)), lambda a, b: bin((a ^ b) & (2**64 - 1)).count("1") <= radius)
        for links in (simhash.links_through_points(frame, radius), simhash.spanning_links(frame, radius, 2), simhash.spanning_links(frame, radius)):
            rows = links.collect()
            pairs = {(min(r), max(r)) for r in rows}
            assert groups(sorted(signed(fps)), lambda a, b: (a, b) in pairs) == want


def test_a_crowd_of_near_copies_gives_few_links(spark):
    rng = random.Random(5)
    crowd = set()
    while len(crowd) < 5000:
        x = 0x0123456789ABCDEF
        for k in rng.sample(range(64), 3):
            x ^= 1 << k
        crowd.add(x)
    alone = {rng.getrandbits(64) for _ in range(300)}
    frame = spark.createDataFrame([(x,) for x in signed(crowd | alone)], "fp long")
    links = simhash.spanning_links(frame).cache()
    assert links.count() < 40 * len(crowd)  # all pairs of this crowd within four bits are over a million
    comp = {r[0]: r[1] for r in components.components(links, "a", "b").collect()}
    assert {comp[x] for x in signed(crowd)} == {min(signed(crowd))} and not set(signed(alone)) & set(comp)


def test_links_of_few_fingerprints_are_never_broadcast(spark):
    from coverspark.llm import common

    rng = random.Random(6)
    crowd = {sum(1 << k for k in rng.sample(range(20), 5)) for _ in range(400)}
    frame = spark.createDataFrame([(x,) for x in signed(crowd)], "fp long")
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "10MB")
        fps = common.written(frame, "few")  # a small file, of which thousands of points a row are made
        for links in (simhash.links_through_points(fps), simhash.near_links(fps)):
            assert links.count() > 0 and "Broadcast" not in links._jdf.queryExecution().executedPlan().toString()
        table = common.written(frame.groupBy("fp").agg(F.count("*").alias("n")).filter("fp % 2 = 0"), "even")
        some = joins.with_counted(fps, table, ["fp"], "n", share=1)
        assert sorted(r[0] for r in some.collect()) == sorted(x for x in signed(crowd) if x % 2 == 0)
        assert sorted(map(tuple, joins.with_counted(fps, table, ["fp"], "n").collect())) == sorted(map(tuple, some.collect()))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)


def test_components(spark):
    rng = random.Random(3)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(k, k + 1) for k in range(400, 470)] + [(5, 5), (None, 2)]
    frame = spark.createDataFrame(links, "x long, y long")
    got = {r[0]: r[1] for r in components.components(frame, "x", "y").collect()}
    assert {r[0]: r[1] for r in components.components(frame, "x", "y", few=0).collect()} == got
    hub = spark.range(1, 30_000).select(F.lit(0).cast("long").alias("x"), F.col("id").alias("y"))
    assert components.components(hub, "x", "y", few=0).filter("component = 0").count() == 30_000
    pairs = {(min(p), max(p)) for p in links if None not in p and p[0] != p[1]}
    nodes = sorted({n for p in pairs for n in p})
    assert got == groups(nodes, lambda a, b: (a, b) in pairs)
    assert components.components(spark.createDataFrame([], "x long, y long"), "x", "y").count() == 0


def test_line_dedup(spark, odd, empty):
    rows = [(k, f"Own {k}\n  SHARED line\t\nx\n\nx") for k in range(10)] + [(10, "shared LINE"), (11, "other\nÉ"), (12, None), (13, "")]
    df = spark.createDataFrame([*rows, rows[11]], "doc_id long, text string")
    got = {r["doc_id"]: r for r in linededup.dedup_lines(df).collect()}
    assert got[3]["kept_text"] == "Own 3\n" and got[3]["n_lines"] == 5 and got[3]["n_dropped"] == 3
    assert got[10]["kept_text"] == "" and got[11]["kept_text"] == "other\nÉ" and got[12]["n_lines"] == got[13]["n_lines"] == 1
    assert linededup.dedup_lines(df).filter("doc_id = 11").count() == 2
    out = linededup.without_shared_lines(odd)
    assert out.columns == odd.columns and out.count() == odd.count() and linededup.without_shared_lines(empty).count() == 0
    # the repeated line stands in one document only
    assert out.filter("text like '%repeated line%'").count() == 1
    plan = linededup.dedup_lines(df)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Pandas" not in plan and "Arrow" not in plan


def test_language_models(spark, odd, empty):
    rng = random.Random(5)
    words = {"xx": ["the", "and", "house"], "yy": ["der", "und", "haus"], "zz": ["le", "et", "maison"]}
    rows = [(k, " ".join(rng.choices(words[lang], k=12)), lang) for k in range(240) for lang in [list(words)[k % 3]]]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = langid.train(docs)
    got = {r["doc_id"]: r for r in langid.identify(docs, model).collect()}
    assert all(got[k]["lang_pred"] == lang and 0 <= got[k]["score"] <= 1 for k, _, lang in rows)
    # code lengths are those of a proper distribution: all continuations of a context sum to one
    p = np.exp2(-model.bits.reshape(-1, model.symbols, 3).astype(float))
    unseen = 257 - model.symbols
    assert np.allclose(p[:, 1:].sum(axis=1) + p[:, 0] * unseen, 1, atol=1e-4)
    out = {r["doc_id"]: r for r in langid.identify(odd, model).collect()}
    assert out[0]["lang_pred"] == out[1]["lang_pred"] == out[5]["lang_pred"] == "und" and out[0]["score"] == 0
    kept = langid.accepted(odd, model)
    assert kept.columns == odd.columns and kept.filter("text is null").count() == 0
    assert langid.identify(empty, langid.train(empty)).count() == 0


def test_code_length_by_hand():
    model = langid.fit([("ab", "q")])
    # the start has been followed by one a: half of the mass is a's, half the escape's
    assert model.code_lengths([b"a"])[0][0] == pytest.approx(1.0)
    assert model.code_lengths([b"z"])[0][0] > 8
    assert model.code_lengths([b""])[0][0] == 0
    assert model.code_lengths([b"ab"])[0][0] < model.code_lengths([b"ba"])[0][0] < model.code_lengths([b"zz"])[0][0]


def test_quality_model(spark, odd, empty):
    rng = random.Random(6)
    docs, labels = [], []
    for k in range(300):
        words = [rng.choice(["alpha", "beta", "gamma", "delta", "eps"]) + str(rng.randrange(9)) for _ in range(30)]
        bad = k % 4 == 0
        docs.append((k, " ".join(w + "###" for w in words) if bad else " ".join(words) + "."))
        labels.append((k, int(not bad)))
    d, lab = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([*labels, (1, None)], "doc_id long, quality int")
    model = quality.train(d, lab)
    got = d.select("doc_id", quality.quality_score(d, model).alias("s")).collect()
    held = [(r["s"] >= 0.5) == (r["doc_id"] % 4 != 0) for r in got if zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1]
    assert sum(held) / len(held) > 0.97
    out = odd.select(quality.quality_score(odd, model).alias("s")).collect()
    assert len(out) == odd.count() and all(0 <= r["s"] <= 1 for r in out)
    none = quality.train(empty, lab.limit(0))
    assert empty.select(quality.quality_score(empty, none)).count() == 0


def test_trees_match_a_plain_walk():
    rng = np.random.default_rng(7)
    x = rng.normal(size=(500, 4))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.5)).astype(float)
    t = quality.fit(x, y, trees=25, depth=3)
    assert ((t.score(x) > 0.5) == (y == 1)).mean() > 0.95

    def walk(row):
        m = t.base
        for f, th, v in zip(t.feature, t.threshold, t.leaf):
            k = 0
            while k < 7:
                k = 2 * k + 1 + int(row[f[k]] > th[k])
            m += v[k - 7]
        return 1 / (1 + np.exp(-m))

    assert np.allclose(t.score(x[:50]), [walk(r) for r in x[:50]])


def jaccard(a, b):
    def s(t):
        w = SPACE.findall(t.translate(LOWER))
        return {tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))} if w else set()

    a, b = s(a), s(b)
    return len(a & b) / len(a | b) if a | b else 1.0


def test_fingerprints(spark, odd, empty):
    got = fingerprints.compared_with_edit(odd).collect()
    assert len(got) == odd.count()
    order = sorted(((r["doc_id"] is not None, r["doc_id"] or 0, r["text"] or "") for r in odd.collect()))
    texts = [t for _, _, t in order]
    want = collections.Counter()
    for k, (has, i, t) in enumerate(order):
        e = fingerprints.edited(t, texts[(k + 1) % len(texts)])
        assert len(e) <= len(t) and e[: len(t) - len(t) // 2] == t[: len(t) - len(t) // 2]
        want[(i if has else None, len(t), hashlib.sha256(e.encode()).hexdigest())] += 1
    assert collections.Counter((r["doc_id"], r["n_chars"], r["edited_sha256"]) for r in got) == want
    assert fingerprints.compared_with_edit(empty).count() == 0
    one = odd.filter("doc_id = 3")
    assert one.count() == 1 and fingerprints.compared_with_edit(one).count() == 1
    rng, errors = random.Random(8), []
    for _ in range(40):
        a = [str(rng.randrange(10**6)) for _ in range(400)]
        b = a[: rng.randrange(400)] + [str(rng.randrange(10**6)) for _ in range(200)]
        a, b = " ".join(a), " ".join(b)
        for bits in (8, 4):
            f = fingerprints.packed([textkernels.squeezed(a), textkernels.squeezed(b)], bits)
            errors.append((bits, float(fingerprints.likeness(f[:1], f[1:], bits)[0]) - jaccard(a, b)))
    assert all(abs(np.mean([e for b, e in errors if b == bits])) < 0.02 for bits in (8, 4)) and max(abs(e) for _, e in errors) < 0.15


def test_licenses(odd, empty):
    import re

    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    got = {r["doc_id"]: r for r in licenses.license_labels(odd).filter("doc_id is not null").collect()}
    for k, t in enumerate(odd_texts()):
        w = word.findall((t or "").translate(LOWER))
        at = [(i, lab) for p, lab in licenses.BASE.items() for q in [p.split()] for i in range(len(w)) if w[i : i + len(q)] == q]
        r = got[k]
        assert (r["n_words"], r["n_base"]) == (len(w), len(at))
        assert (r["first_word"], r["last_word"]) == ((min(at)[0], max(at)[0]) if at else (None, None))
        assert r["base_labels"] == ",".join(sorted({lab for _, lab in at})) and set(r["base_labels"].split(",")) <= set(r["labels"].split(","))
    assert licenses.license_labels(odd).count() == odd.count() and licenses.license_labels(empty).count() == 0


def test_license_spans_with_a_word_put_in(spark):
    text = "Here: permission is hereby kindly granted free of charge to any person obtaining a copy of this software and associated documentation files."
    _, spans = licenses.scan(spark.createDataFrame([(1, text)], "doc_id long, text string"))
    r = spans.filter("label = 'mit-text'").first()
    assert r["start"] == 1 and r["words"] == 21 and 0.8 < r["score"] < 1
    loops = ["all rights reserved rights reserved rights reserved rights reserved", "creative commons creative commons creative commons creative commons attribution", "all reserved rights"]
    texts = spark.createDataFrame([*enumerate(loops)], "doc_id long, text string")
    assert [r["labels"] for r in licenses.license_labels(texts).orderBy("doc_id").collect()] == ["all-rights-reserved", "cc-by", ""]


def test_license_labels_against_a_plain_search(spark):
    """Labels of templates with words put in, left out and repeated, held against a search by words instead of hashes."""
    rng = random.Random(31)

    def covered(words, template, shift=2, share=0.7):
        t, best = template.split(), 0.0
        spots = collections.defaultdict(set)
        for i in range(len(words) - 1):
            for k in range(len(t) - 1):
                if words[i : i + 2] == t[k : k + 2]:
                    spots[i - k].add(k)
        for d in spots:
            best = max(best, len(spots[d]) / (len(t) - 1), len(set().union(*[spots[e] for e in spots if d <= e <= d + 2 * shift])) / (len(t) - 1))
        return best >= share

    texts = []
    for template in licenses.TEMPLATES:
        for _ in range(12):
            words = template.split()
            for _ in range(rng.randrange(4)):
                at = rng.randrange(len(words))
                words[at:at] = [] if rng.random() < 0.4 else [rng.choice(["kindly", words[0], words[-1]])]
                if rng.random() < 0.4:
                    del words[rng.randrange(len(words))]
            texts.append(" ".join(["before", *words, rng.choice(["after", *template.split()])]))
    got = {r["doc_id"]: r["labels"] for r in licenses.license_labels(spark.createDataFrame([*enumerate(texts)], "doc_id long, text string")).collect()}
    for k, t in enumerate(texts):
        own = {lab for p, lab in licenses.TEMPLATES.items() if covered(t.split(), p)}
        own |= {lab for p, lab in licenses.BASE.items() if f" {p} " in f" {t} "}
        assert got[k] == ",".join(sorted(own)), t


def test_embeddings_against_brute_force(spark):
    rng = np.random.default_rng(9)
    base = rng.normal(size=(150, 16))
    x = np.concatenate([base, base[:60] + rng.normal(size=(60, 16)) * 0.1, base[:5], base[:40] + rng.normal(size=(40, 16)) * 0.3]).astype(np.float32)
    rows = [(k, v.tolist()) for k, v in enumerate(x)] + [(900, None), (901, [0.0] * 16), (902, [float("nan")] * 16), (903, [None] * 16), (904, []), (905, [1.0, 2.0]), (906, [2.0, 4.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("node", F.lit(1))
    got = {r["vec_id"]: r for r in embeddings.near_vectors(df, recall=1.0, block=32).collect()}
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    near = u @ u.T >= 0.9
    found, true = sum(got[k]["n_links"] for k in range(len(x))), int(near.sum()) - len(x)
    assert 0.97 * true <= found <= true
    want = groups(range(len(x)), lambda a, b: near[a, b])
    assert np.mean([got[k]["component_id"] == want[k] for k in range(len(x))]) > 0.97
    assert all(got[k]["n_links"] == 0 and got[k]["component_id"] == k and got[k]["kept"] for k in (900, 901, 902, 903, 904))
    assert got[905]["n_links"] == 1 and got[906]["component_id"] == 905 and not got[906]["kept"]
    assert embeddings.near_vectors(df.limit(0)).count() == 0


def test_cells_come_in_order_of_distance():
    rng = np.random.default_rng(10)
    m = embeddings.MultiIndex(rng.normal(size=(7, 3)), rng.normal(size=(5, 3)), 9)
    q = rng.normal(size=(20, 6))
    cells, far = m.visited(q)
    d1, d2 = m.distances(q)
    for k in range(20):
        total = (d1[k][:, None] + d2[k][None, :]).ravel()
        assert set(cells[k]) == set(np.argsort(total)[:9]) and far[k] == pytest.approx(np.sort(total)[8])
        assert m.reaches(q[k : k + 1], far[k : k + 1], cells[k][-1:]).all()


def test_mixing_targets():
    assert mixing.fill([100, 100, 100], [5, 2, 1], 3) == pytest.approx([187.5, 75, 37.5])
    assert mixing.fill([10, 100, 100], [5, 2, 1], 3) == pytest.approx([30, 120, 60])
    assert mixing.fill([0, 10], [5, 2], 3) == [0, 10] and mixing.fill([], [], 3) == []


def test_mixing(spark, odd, empty):
    rng = random.Random(11)
    rows = [(k, " ".join(["w"] * rng.randrange(1, 60)), f"s{k % 7}" if k % 2 else "hot") for k in range(800)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = [r.asDict() for r in mixing.plan(df).collect()]
    assert len(got) == 800 and all(r["taken"] == r["copies"] * r["size"] <= 3 * r["size"] and len(r["positions"]) == r["copies"] for r in got)
    by = collections.defaultdict(list)
    for r in got:
        by[r["source"]].append(r)
    for s in by.values():
        assert abs(sum(r["taken"] for r in s) - s[0]["target"]) <= 5 and s[0]["source_size"] == sum(r["size"] for r in s)
        assert all(0 <= p <= 1 for r in s for p in r["positions"])
    # the schedules repeat over hot, s0, s1, ...: falling, flat, rising
    early, flat, late = ([p for s in names for r in by[s] for p in r["positions"]] for names in (["hot", "s2", "s5"], ["s0", "s3", "s6"], ["s1", "s4"]))
    assert np.mean(early) < 0.47 and 0.44 < np.mean(flat) < 0.56 and np.mean(late) > 0.53
    again = {r["id"]: r["positions"] for r in mixing.plan(df.repartition(5)).collect()}
    assert again == {r["id"]: r["positions"] for r in got}
    out = mixing.mixed(df)
    assert out.columns == df.columns
    assert collections.Counter(r["doc_id"] for r in out.collect()) == {r["id"]: r["copies"] for r in got if r["copies"]}
    plan = mixing.plan(odd).collect()
    assert len(plan) == odd.count()
    assert mixing.mixed(odd).count() == sum(r["copies"] for r in plan) and mixing.mixed(empty).count() == 0


def test_token_files(spark, odd, empty, tmp_path):
    from tokenizers import Tokenizer

    path = tokenizer_path("byte_bpe_50k.json")
    plain = Tokenizer.from_file(path)
    tokenids.write_ids(odd, f"file://{tmp_path}/ids", path)
    got = [r.asDict() for r in tokenids.ledger(spark, f"file://{tmp_path}/ids").orderBy("start").collect()]
    tied = odd.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("tie", F.xxhash64("text")).collect()
    order = [x[:2] + x[3:] for x in sorted((r["doc_id"] is not None, r["doc_id"] or 0, r["tie"], r["text"]) for r in tied)]
    at = 0
    for r, (has, i, t) in zip(got, order):
        ids = plain.encode(t, add_special_tokens=False).ids + [2]
        assert r["start"] == at and r["n_tokens"] == len(ids) and r["doc_id"] == (i if has else None)
        at += len(ids)
    sums = collections.Counter((i if has else None, zlib.crc32(np.array(plain.encode(t, add_special_tokens=False).ids + [2], "<u4").tobytes())) for has, i, t in order)
    assert collections.Counter((r["doc_id"], r["ids_crc32"]) for r in got) == sums
    one = tokenids.read_ids(spark, f"file://{tmp_path}/ids", F.col("doc_id") == 14)
    assert one.count() == 1 and "EqualTo(doc_id,14)" in one._jdf.queryExecution().toString()
    tokenids.write_ids(empty, f"file://{tmp_path}/none", path)
    assert tokenids.ledger(spark, f"file://{tmp_path}/none").count() == 0


def test_byte_bpe_equals_the_library():
    path = tokenizer_path("byte_bpe_50k.json")
    rng, signs = random.Random(12), "ab  \n\t\r'sévrellmdt.,!1２ ñ'LX日😀\u00a0\u3000\u0085٣́"
    texts = ["".join(rng.choice(signs) for _ in range(rng.randrange(24))) for _ in range(8000)]
    texts += ["a<|endoftext|>b", "a <|endoftext|> b", "<|endoftext|>", "", None, "''s", "'", "x're y've'll", " '", "'s" * 9, "x" * 30_000, " \n" * 5_000]
    for limit in (40, 100_000):  # forgetting changes nothing
        e = tokenids.ByteBpe(path, limit)
        for a in range(0, len(texts), 500):
            some = texts[a : a + 500]
            ids, n = e.batch(pa.array(some, pa.string()))
            stop = np.cumsum(n)
            for t, z, k in zip(some, stop, n):
                assert ids[z - k : z].tolist() == e.whole.encode(t or "", add_special_tokens=False).ids, repr(t)
    assert all(len(x) == 0 for x in e.batch(pa.array([], pa.string())))


def test_token_files_skip_by_metadata(spark, tmp_path):
    """Row indexes and Bloom filters on the id stand in the files, and a lookup reads few of the rows."""
    from pyarrow import orc

    rows = spark.range(0, 60_000, 1, 4).select((F.col("id") * 2).alias("doc_id"), F.lit("some words").alias("text"))
    path = f"file://{tmp_path}/ids"
    tokenids.write_ids(rows, path, tokenizer_path("byte_bpe_50k.json"))
    files = sorted(str(f) for f in tmp_path.glob("ids/*.orc"))
    bounds = [(t["doc_id"][0].as_py(), t["doc_id"][-1].as_py()) for t in (orc.ORCFile(f).read(["doc_id"]) for f in files)]
    assert all(a[1] < b[0] for a, b in zip(bounds, bounds[1:]))  # files do not overlap

    def read(i: int) -> tuple[int, int]:
        got = tokenids.read_ids(spark, path, F.col("doc_id") == i)
        n = len(got.collect())
        plan = got._jdf.queryExecution().executedPlan()
        scan = plan.collectLeaves().apply(0)
        scan = scan.child() if scan.nodeName() == "InputAdapter" else scan
        return n, scan.metrics().apply("numOutputRows").value()

    found, seen = read(60_002)
    assert found == 1 and seen <= 10_000  # one row group of one file
    absent, seen = read(60_003)  # inside the range of a file: only the Bloom filter can tell
    assert absent == 0 and seen == 0


def test_pieces_equal_the_library(odd, empty):
    path = tokenizer_path("piece_bpe_32k.model")
    rng, signs = random.Random(13), "ab  the\n\té,.!1２▁<0x0A>日€😀 ing tion"
    texts = ["".join(rng.choice(signs) for _ in range(rng.choice([2, 8, 30, 80]))) for _ in range(4000)] + [t or "" for t in odd_texts()] + [" ", "▁", "  ", "x" * 3_000 + " ", None]
    for limit in (50, 100_000):
        m = pieces.MergePieces(path, limit)
        for a in range(0, len(texts), 400):
            some = texts[a : a + 400]
            want = m.library.encode([t or "" for t in some])
            ids, n = m.batch(pa.array(some, pa.string()))
            assert n.tolist() == [len(w) for w in want] and ids.tolist() == [k for w in want for k in w]
            assert m.decoded(ids, n).to_pylist() == m.library.decode(want)
            assert not m.seen
    # rows of ids that no text has: broken bytes, control and unknown pieces
    rows = [[rng.choice([0, 1, 2, 3 + 0xC3, 3 + 0xA9, 3 + 0x20, 3 + 0xFF, 300, 5000, m.piece["▁"], m.piece["▁the"]]) for _ in range(rng.randrange(9))] for _ in range(3000)]
    size = np.array([len(r) for r in rows])
    assert m.decoded(np.array([k for r in rows for k in r], np.uint32), size).to_pylist() == [m.decode(r) for r in rows]
    assert [m.decode(r) for r in rows] == m.library.decode(rows)


def test_a_wrong_part_is_found_by_the_library():
    m = pieces.MergePieces(tokenizer_path("piece_bpe_32k.model"))
    m.rank = {p: -r for p, r in m.rank.items() if len(p) < 3}
    with pytest.raises(AssertionError, match="differs"):
        m.batch(pa.array(["some ordinary words"]))


def test_the_agenda_merges_as_a_plain_search():
    m = pieces.MergePieces(tokenizer_path("piece_bpe_32k.model"))
    rng = random.Random(21)
    for t in ["".join(rng.choice("theraindsto▁") for _ in range(rng.choice([1, 3, 9, 47, 48, 49, 200]))) for _ in range(300)]:
        symbol = list(t)
        while pairs := [(m.rank[a + b], k) for k, (a, b) in enumerate(zip(symbol, symbol[1:])) if a + b in m.rank]:
            _, k = min(pairs)
            symbol[k : k + 2] = [symbol[k] + symbol[k + 1]]
        assert m.merge(t) == symbol


def test_piece_tables(odd, empty):
    path = tokenizer_path("piece_bpe_32k.model")
    m = pieces.model(path)
    got = {r["doc_id"]: r for r in pieces.digests(odd, path).filter("doc_id is not null").collect()}
    for k, t in enumerate(odd_texts()):
        assert got[k]["decoded_sha256"] == hashlib.sha256(m.library.decode(m.library.encode(t or "")).encode()).hexdigest()
    back = pieces.decode(pieces.encode(odd, path), path)
    assert back.count() == odd.count() and pieces.digests(empty, path).count() == 0


def test_pipeline_on_a_small_corpus(spark, tmp_path):
    import corpus_pipeline

    rng = random.Random(14)
    words = {"en": ["the", "and", "of", "house", "river", "stone", "light"], "fr": ["le", "et", "la", "maison", "fleuve", "pierre", "jour"]}
    rows = []
    for k in range(120):
        lang = ["en", "fr"][k % 2]
        own = " ".join(rng.choice(words[lang]) + str(rng.randrange(50)) for _ in range(40))
        rows.append((k, f"{own}\nshared footer line", lang, f"s{k % 3}", 0))
    rows += [(200 + k, rows[k][1], rows[k][2], rows[k][3], 0) for k in range(10)] + [(300, None, None, "s0", 0), (301, "12 34", "en", "s1", 0)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    out = [r.asDict() for r in corpus_pipeline.run(spark, str(tmp_path)).collect()]
    ids = collections.Counter(r["doc_id"] for r in out)
    assert set(ids) <= set(range(120))  # copies, the null text and the text without letters are gone
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=tokenizer_path("piece_bpe_32k.model"))
    for r in out:
        text = rows[r["doc_id"]][1].split("\n")[0]  # the shared line is gone
        tokens = [*library.encode(text), library.eos_id()]
        assert r["n_tokens"] == len(tokens) and r["ids_sha256"] == hashlib.sha256(" ".join(map(str, tokens)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(library.decode(tokens).encode()).hexdigest()
    # 120 documents of 40 words, 40 of each source: 3,000 words for s0, 1,200 for s1 and 600 for s2, that is 75, 30 and 15 copies
    assert collections.Counter({s: sum(n for k, n in ids.items() if k % 3 == s) for s in range(3)}) == {0: 75, 1: 30, 2: 15}
    assert max(ids.values()) <= 3


def test_pipeline_stages_on_odd_rows(spark, odd, empty):
    """Each stage takes null ids, odd texts, repeated rows, clashing columns and no rows at all."""
    import corpus_pipeline

    for docs in (odd, empty):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, "")
            assert out.count() <= 3 * odd.count(), name
            assert docs is odd or out.count() == 0, name
            if name != corpus_pipeline.STAGES[-1][0]:
                assert out.columns == docs.columns, name


def test_near_copies_of_the_pipeline_stage(spark, odd, empty):
    import corpus_pipeline

    stage = dict(corpus_pipeline.STAGES).get("near_dedup") or dict(corpus_pipeline.STAGES)["simhash_near_dedup"]
    rng, rows, gone, stay = random.Random(15), [], set(), set()
    for k in range(120):
        words = [f"w{rng.randrange(10**6)}" for _ in range(rng.choice([60, 200, 700]))]
        rows.append((10 * k, " ".join(words)))
        stay.add(10 * k)
        for n, edits in enumerate((0.004, 0.01, 0.02, 0.03, 0.04, 0.08)):
            w = [f"x{rng.randrange(10**6)}" if rng.random() < edits else x for x in words]
            rows.append((10 * k + n + 1, " ".join(w)))
            near = max(jaccard(" ".join(w), t) for i, t in rows[:-1] if i // 10 == k)
            (gone if near >= 0.8 else stay).add(rows[-1][0])
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = [r["doc_id"] for r in stage(spark, docs, "").collect()]
    assert len(kept) == len(set(kept)) and len(gone) > 250 and len(stay) > 200
    # a row of similarity below the threshold with every earlier one stays, without exception
    assert stay <= set(kept)
    # a copy stays only if all that it is near to went before it
    text, lost = dict(rows), 0
    for i in set(kept) - stay:
        lost += any(jaccard(text[i], text[j]) >= 0.8 for j in kept if j // 10 == i // 10 and j < i)
    assert lost <= 0.005 * len(gone)
    out = stage(spark, odd, "")
    alike = sorted({textkernels.squeezed(t).decode() for t in [*odd_texts(), "no id here"]})
    assert out.columns == odd.columns and out.count() == len(set(groups(alike, lambda a, b: jaccard(a, b) >= 0.8).values()))
    assert stage(spark, empty, "").count() == 0


def test_sketches_pass_pairs_at_the_threshold(spark):
    rng = random.Random(43)
    rows, like = [], []
    for size in (12, 60, 200, 900):
        for _ in range(60):
            a = [f"w{rng.randrange(10**6)}" for _ in range(size)]
            b = list(a)
            for k in rng.sample(range(size), rng.randrange(0, max(2, size // 12))):
                b[k] = "edited"
            x, y = neardup.shingles(" ".join(a)), neardup.shingles(" ".join(b))
            rows.append((len(rows), " ".join(a), " ".join(b)))
            like.append(len(x & y) / len(x | y))
    df = spark.createDataFrame(rows, "k int, a string, b string")
    got = df.select("k", neardup.signature(F.col("a")).alias("s"), neardup.signature(F.col("b")).alias("t")).select("k", neardup.may_reach("s", "t", 0.8).alias("may"))
    may = {r["k"]: r["may"] for r in got.collect()}
    assert all(may[k] for k, j in enumerate(like) if j >= 0.8) and sum(j >= 0.8 for j in like) > 40
    assert not any(may[k] for k, j in enumerate(like) if j < 0.45 and len(rows[k][1].split()) >= 200) and any(not m for m in may.values())


def test_leaders_of_a_bucket_are_compared_in_turn(spark):
    # one bucket holds unlike texts and a copy of the last of them: later leaders find it
    texts = [" ".join(f"t{k}w{j}" for j in range(40)) for k in range(6)]
    texts.append(texts[5] + " end")
    docs = spark.createDataFrame([(k, k, t) for k, t in enumerate(texts)], "k1 long, k2 long, text string")
    f = F.struct(F.lit(False).alias("no_id"), F.col("k1").alias("id"), "k1", "k2").alias("f")
    got = neardup.dropped_nodes(docs.select(f, F.array(F.lit(1), F.lit(2)).cast("array<long>").alias("bands"), F.array_repeat(F.lit(0).cast("long"), 8).alias("bits"), F.lit(256).alias("filled")), docs, 0.8)
    assert [r["f"]["id"] for r in got.collect()] == [6]


def test_added_tokens_are_cut_as_the_library_cuts_them(spark, tmp_path):
    from tokenizers import Tokenizer

    path = tokenizer_path("byte_bpe_50k.json")
    untouched = Tokenizer.from_file(path)
    rng, e = random.Random(16), tokenids.ByteBpe(path, 50)
    signs = ["a", "b ", " ", "\n", "é", "<|endoftext|>", " <|endoftext|> ", "<|endoftext|", "|>", "日", "1", "'s"]
    texts = ["a<|endoftext|>b", *("".join(rng.choices(signs, k=rng.randrange(10))) for _ in range(3000))]
    for a in range(0, len(texts), 100):
        ids, n = e.batch(pa.array(texts[a : a + 100]))
        for t, z, k in zip(texts[a : a + 100], np.cumsum(n), n):
            assert ids[z - k : z].tolist() == untouched.encode(t, add_special_tokens=False).ids, repr(t)
    tokenids.write_ids(spark.createDataFrame([*enumerate(texts[:50])], "doc_id long, text string"), f"file://{tmp_path}/ids", path)
    got = {r["doc_id"]: r for r in tokenids.ledger(spark, f"file://{tmp_path}/ids").collect()}
    at = 0
    for k, t in enumerate(texts[:50]):
        ids = untouched.encode(t, add_special_tokens=False).ids + [2]
        assert (got[k]["start"], got[k]["n_tokens"], got[k]["ids_crc32"]) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)


def test_text_queries_and_stages_broadcast_small_files_only(spark, tmp_path, empty):
    import corpus_pipeline
    from coverspark.llm import common

    empty.write.parquet(f"{tmp_path}/documents.parquet")
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        for use in (lambda: common.table(spark, str(tmp_path), "documents"), lambda: corpus_pipeline.simhash_near_dedup(spark, empty, str(tmp_path)), lambda: corpus_pipeline.line_dedup(spark, empty, str(tmp_path))):
            spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "10MB")
            use()
            assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold") == "262144"
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)


def test_tidied_gives_the_drivers_native_memory_back(spark, monkeypatch):
    from coverspark.llm import common

    asked = []
    assert common.trimmed(spark)
    monkeypatch.setattr(common, "trimmed", asked.append)
    common.tidied(spark)
    assert asked == [spark]
