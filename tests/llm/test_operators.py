import os
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from graftwork.llm import bytededup, decontaminate, licenses, lines, neardup, packing, queries, substrings, suffixarrays, topk, toxicity, urlfilter

ODD = [(-1, None), (-2, ""), (-3, " \n\t "), (-4, "one two"), (-5, "One, two!"), (-6, "x" * 3000), (-7, "ab " * 900), (-8, "ab " * 900), (-9, "Çà été 12 ÀB ß́ end.")]


@pytest.fixture(scope="module")
def docs(spark, tiny):
    real = spark.read.parquet(f"{tiny}/documents.parquet").select("doc_id", "text")
    return real.unionByName(spark.createDataFrame(ODD, "doc_id long, text string")).cache()


@pytest.fixture(scope="module")
def rows(docs):
    return [tuple(r) for r in docs.collect()]


def none(spark, columns="doc_id long, text string, lang string"):
    return spark.createDataFrame([], columns)


def test_decontamination(spark, docs, rows, tiny):
    items = [(0, "one two"), (1, None), (2, ""), (3, "ab ab ab ab ab ab ab ab ab ab ab"), (4, "ÇÀ été")] + [(r["item_id"] + 10, r["text"]) for r in spark.read.parquet(f"{tiny}/benchmark.parquet").collect()]
    bench = spark.createDataFrame(items, "item_id long, text string")
    want = sorted(decontaminate.brute_force(rows, items))
    for size in (16 << 20, 300):  # one block of items, and many
        assert sorted(map(tuple, decontaminate.digest(decontaminate.find_matches(docs, bench, block_bytes=size, shard_bytes=20_000)).collect())) == want
    clean = decontaminate.remove_contaminated(docs.selectExpr("doc_id", "text", "1 as n_hit", "2 as items"), bench)
    assert sorted(r["doc_id"] for r in clean.collect()) == sorted(w[0] for w in want if not w[-1])
    assert clean.columns == ["doc_id", "text", "n_hit", "items"]
    assert decontaminate.find_matches(none(spark), bench).count() == 0
    assert decontaminate.find_matches(docs, none(spark, "item_id long, text string")).where("n_hit > 0").count() == 0


def test_longest_matches_are_reported(spark):
    some = [(1, "a b c d e f g h i j k l x"), (2, "q a b c d e f g h i j"), (3, " ".join([*"abcdefghij", *"mnopqrstuv"])), (4, "b c d e f g h i j k m n o p q r s t u v")]
    d = spark.createDataFrame(some, "doc_id long, text string")
    b = spark.createDataFrame([("t", "z a b c d e f g h i j k l"), ("s", "m n o p q r s t u v w"), (None, "m n o p q r s t u v")], "item_id string, text string")
    for size in (1 << 20, 5):
        got = {r["doc_id"]: r for r in decontaminate.find_matches(d, b, block_bytes=size).collect()}
        assert {k: (r["longest"], r["n_hit"], r["items"]) for k, r in got.items()} == {1: (12, 12, ["t"]), 2: (10, 10, ["t"]), 3: (10, 20, ["s", "t"]), 4: (10, 20, ["s", "t"])}
        assert [tuple(m) for m in got[1]["matches"]] == [("t", 1, 0, 12)] and [tuple(m) for m in got[2]["matches"]] == [("t", 1, 1, 10)]
        assert [tuple(m) for m in got[3]["matches"]] == [("t", 1, 0, 10), (None, 0, 10, 10), ("s", 0, 10, 10)]
        assert [tuple(x) for x in got[3]["spans"]] == [(0, 20)]


def test_near_duplicates(spark, docs, rows):
    rng = random.Random(5)
    base = [f"w{rng.randrange(10**6)}" for _ in range(120)]
    near = [(5000 + k, " ".join(w if j not in (k % 100, (k * 7) % 100) else f"e{k}" for j, w in enumerate(base))) for k in range(60)]
    far = [(6000, " ".join(base[:60] + [f"v{k}" for k in range(60)]))]
    every = rows + near + far
    d = docs.unionByName(spark.createDataFrame(near + far, "doc_id long, text string"))
    got = {r["doc_id"]: r["class_id"] for r in neardup.classes(d, split=10).collect()}
    assert got == neardup.brute_force(every)
    kept = neardup.keep_one(d.selectExpr("doc_id", "text", "'x' as class_id", "doc_id as k1"))
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(set(got.values()))
    assert kept.columns == ["doc_id", "text", "class_id", "k1"]
    assert neardup.classes(none(spark)).count() == 0
    gone = spark.createDataFrame([(None, "a b c"), (None, "a b c"), (3, "a b c"), (3, "a b c"), (4, None)], "doc_id long, text string")
    assert sorted((tuple(r) for r in neardup.classes(gone).select("doc_id", "class_id").collect()), key=repr) == sorted([(None, None), (None, None), (3, 3), (3, 3), (4, 4)], key=repr)


def test_near_duplicates_do_not_depend_on_the_order_of_rows(spark):
    rng = random.Random(9)
    a, b = (" ".join(f"{c}{rng.randrange(10**6)}" for _ in range(40)) for c in "ab")
    some = [(1, a), (1, b), (2, a), (3, b), (4, None), (4, a)]
    seen = []
    for order in (some, some[::-1], some[2:] + some[:2]):
        d = spark.createDataFrame(order, "doc_id long, text string").repartition(3)
        seen.append(sorted({(r["doc_id"], r["class_id"]) for r in neardup.classes(d).collect()}))
    assert seen[0] == seen[1] == seen[2] and len(seen[0]) == 4
    with pytest.raises(ValueError, match="integer"):
        neardup.classes(spark.createDataFrame([("x", "y")], "doc_id string, text string"))


def borderline(n, seed=8, words=204, edits=3):
    """Copies of one absent base, each with a few words changed: pairs lie on both sides of a similarity of 0.8."""
    rng = random.Random(seed)
    base = [f"b{rng.randrange(10**6)}" for _ in range(words)]
    return [(k, " ".join(f"e{k}" if j in at else w for j, w in enumerate(base))) for k in range(n) for at in [set(rng.sample(range(words), edits))]]


@pytest.mark.parametrize("split", [200, 60])
def test_near_duplicates_at_the_border(spark, split):
    some = borderline(400)
    d = spark.createDataFrame(some, "doc_id long, text string")
    got = {r["doc_id"]: r["class_id"] for r in neardup.classes(d, split=split).collect()}
    want = neardup.brute_force(some)
    assert got == want


def test_registers_estimate_probability_jaccard():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 1 << 62, 300).astype(np.uint64)
    b = np.concatenate([a[:240], rng.integers(0, 1 << 62, 60).astype(np.uint64)])
    wa, wb = rng.integers(1, 5, 300).astype(float), rng.integers(1, 5, 300).astype(float)
    seen = [(lambda r: (r[0] == r[1]).mean())(neardup.sketch(np.repeat([0, 1], 300), neardup.mix(np.concatenate([a, b]) + np.uint64(k)), np.concatenate([wa, wb]), 2)) for k in range(40)]
    order_a, order_b = np.argsort(a), np.argsort(b)
    assert np.mean(seen) == pytest.approx(neardup.similarity((a[order_a], wa[order_a]), (b[order_b], wb[order_b]))[1], abs=0.02)


def test_probability_jaccard_by_definition():
    a, b = (np.array([1, 2, 3]), np.array([1.0, 2.0, 3.0])), (np.array([2, 3, 4]), np.array([2.0, 1.0, 5.0]))
    p, q = {1: 1 / 6, 2: 2 / 6, 3: 3 / 6}, {2: 2 / 8, 3: 1 / 8, 4: 5 / 8}
    want = sum(1 / sum(max(p.get(j, 0) / p[i], q.get(j, 0) / q[i]) for j in range(1, 5)) for i in (2, 3))
    assert neardup.similarity(a, b) == (pytest.approx(0.5), pytest.approx(want))


def test_url_filter(spark, tiny):
    odd = [(-1, None), (-2, "nourl"), (-3, "HTTP://A.Example.NET?x"), (-4, "http://org/es/"), (-5, "http://org/es/"), (-6, "https://x.com/en/é#f"), (-7, "://")]
    p = spark.read.parquet(f"{tiny}/pages.parquet").select("page_id", "url").unionByName(spark.createDataFrame(odd, "page_id long, url string"))
    want = urlfilter.brute_force([tuple(r) for r in p.collect()])
    got = {r["page_id"]: r for r in urlfilter.judge(p).collect()}
    assert {k: tuple(r)[1:5] for k, r in got.items()} == {k: w[:4] for k, w in want.items()}
    assert all(got[k]["score"] == pytest.approx(w[4]) for k, w in want.items())
    assert urlfilter.judge(none(spark, "page_id long, url string")).count() == 0
    few = spark.createDataFrame([(1, "http://q.de/x"), (1, "http://q.de/x")], "page_id long, url string")
    assert [r["verdict"] for r in urlfilter.judge(few).collect()] == ["allow", "allow"]
    assert urlfilter.keep_allowed(few.selectExpr("page_id", "url", "1 as score")).columns == ["page_id", "url", "score"]


def test_word_substrings(spark, docs, rows):
    assert sorted(map(tuple, substrings.remove_repeats(docs).collect())) == sorted(substrings.brute_force(rows))
    some = [(1, "a b c d e f"), (2, "x b c d e y"), (3, "b c d e"), (4, None), (5, "q q q q q q"), (5, "a\tb\nc d e f"), (None, "z")]
    d = spark.createDataFrame(some, "doc_id long, text string")
    assert sorted(map(tuple, substrings.remove_repeats(d, window=4).collect()), key=repr) == sorted(substrings.brute_force(some, 4), key=repr)
    assert substrings.remove_repeats(none(spark)).count() == 0
    out = substrings.remove_repeats(d, window=4, with_text=True).where("doc_id = 2").first()
    assert out["kept"] == "x y"


def test_toxicity_learns_and_keeps_labels_out(spark):
    rng = random.Random(2)
    words = [f"w{k}" for k in range(400)]

    def text(bad):
        w = [rng.choice(words) for _ in range(60)]
        for _ in range(3 if bad else 0):
            w[rng.randrange(60)] = rng.choice(["vile", "rotten"])
        return " ".join(w)

    data = [(k, text(k % 4 == 0), "en" if k % 3 else "de", int(k % 4 == 0)) for k in range(1200)]
    d = spark.createDataFrame([r[:3] for r in data] + [(9001, None, "en"), (9002, "", None), (None, "vile", "en")], "doc_id long, text string, lang string")
    lab = spark.createDataFrame([(r[0], 1, r[3]) for r in data], "doc_id long, quality int, toxic int")
    got = toxicity.judge(d, lab).collect()
    truth = {r[0]: r[3] for r in data}
    held = [(r["predicted"], truth[r["doc_id"]]) for r in got if r["held_out"] and r["doc_id"] in truth]
    assert len(got) == 1203 and len(held) > 150 and np.mean([a == b for a, b in held]) > 0.97
    assert all(0 <= r["score"] <= 1 for r in got)
    swapped = lab.withColumn("toxic", lab["toxic"] * 0 + (1 - lab["toxic"])).where("pmod(crc32(cast(doc_id as string)), 5) = 0").unionByName(lab.where("pmod(crc32(cast(doc_id as string)), 5) <> 0"))
    assert {r["doc_id"]: r["score"] for r in toxicity.judge(d, swapped).collect()} == {r["doc_id"]: r["score"] for r in got}
    kept = toxicity.drop_toxic(d.selectExpr("doc_id", "text", "lang", "7 as score", "'r' as rejected"), lab)
    assert kept.columns == ["doc_id", "text", "lang", "score", "rejected"] and 850 < kept.count() < 960
    assert toxicity.judge(none(spark), lab.limit(0)).count() == 0


def labelled(n, words=20):
    rng = random.Random(6)
    return [(k, " ".join([*(f"w{rng.randrange(300)}" for _ in range(words))] + (["vile" if k < n // 2 else "rotten"] if k % 4 == 0 else ["mild"])), "en" if k % 3 else "de", int(k % 4 == 0)) for k in range(n)]


def test_toxicity_thresholds_cover_all_labelled_rows(spark):
    import zlib

    data = labelled(3000)
    d = spark.createDataFrame([r[:3] for r in data], "doc_id long, text string, lang string")
    lab = spark.createDataFrame([(r[0], r[3]) for r in data], "doc_id long, toxic int")
    s = toxicity.Settings(most_docs=300)
    model, cuts = toxicity.train(d, lab, s)
    assert set(cuts) == {"", "de", "en"}  # fold 1 has enough German ones, a draw of 300 does not
    mine = [r for r in data if zlib.crc32(str(r[0]).encode()) % 5 == 1]
    got = {r["lang"]: (r["n"], r["p"]) for r in toxicity.calibration(d, lab, model, (1,)).groupBy("lang").agg(F.sum("rows").alias("n"), F.sum("positive").alias("p")).collect()}
    n, p = ({lang: sum(r[3] if k else 1 for r in mine if r[2] == lang) for lang in ("de", "en")} for k in (0, 1))
    assert got == {lang: (n[lang], p[lang]) for lang in n}


def test_toxicity_trains_on_a_hash_order(spark):
    data = labelled(1200)
    d = spark.createDataFrame([r[:3] for r in data], "doc_id long, text string, lang string")
    lab = spark.createDataFrame([(r[0], r[3]) for r in data], "doc_id long, toxic int")
    got = toxicity.judge(d, lab, toxicity.Settings(most_words=6000)).collect()
    late = [r["predicted"] for r in got if r["held_out"] and r["doc_id"] >= 600 and r["doc_id"] % 4 == 0]
    assert len(late) > 10 and np.mean(late) > 0.9


def test_best_cut():
    bins, rows, positive = np.array([-64, 0, 128, 64]), np.array([5, 2, 3, 2]), np.array([0, 0, 3, 2])
    assert toxicity.best_cut(bins, rows, positive) == (1 + 1 / 64) / 2
    assert toxicity.best_cut(bins, rows, positive * 0) == float("inf")


def test_line_templates(spark):
    rows = [(k, f"own words of text number {'abc'[k % 3] * (k + 1)} here\nPrinted on page {k} of 99\n\ncommon footer line") for k in range(12)] + [(50, None), (51, ""), (52, "common footer line"), (None, "common footer line")]
    d = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("doc_id", "text", "1 as template", "2 as keeper")
    got = {r["doc_id"]: r for r in lines.drop_lines(d, min_docs=10).collect()}
    assert got[0]["text"] == rows[0][1] and got[3]["text"] == "" and got[3]["n_dropped"] == 3
    assert got[52]["text"] == "" and got[None]["text"] == "" and got[50]["text"] is None and got[51]["n_lines"] == 1
    long = [(k, " ".join([f"t{j}x" if j < 8 else f"{'qwerty'[j % 6]}{'ab' * k}" for j in range(16)])) for k in range(11)]
    wide = lines.drop_lines(spark.createDataFrame(long, "doc_id long, text string"), min_docs=10)
    assert wide.agg({"n_dropped": "sum"}).first()[0] == 10
    assert lines.drop_lines(none(spark)).count() == 0


def test_line_fields_are_learnt_in_the_leaf(spark):
    users = [(k, f"user {'abcdefghijkl'[k] * 3} logged in") for k in range(12)]
    others = [(100 + k, f"{w} stands alone here") for k, w in enumerate(["one", "two", "six", "ten"])]
    nobody = [(None, "a line of nobody")] * 12
    d = spark.createDataFrame(users + others + nobody, "doc_id long, text string")
    got = [tuple(r) for r in lines.drop_lines(d, counts=False).collect()]
    assert sorted((r for r in got if r[0] is not None)) == sorted([users[0], *((k, "") for k, _ in users[1:]), *others])
    assert [t for i, t in got if i is None] == [""] * 12  # a row without an id never keeps


def test_line_tree_equals_brute_force(spark):
    rng = random.Random(12)
    verbs, names = ["opened", "closed", "moved"], [f"n{chr(97 + k)}{chr(97 + j)}" for k in range(26) for j in range(3)]
    line = lambda: rng.choice([f"session {rng.choice(verbs)} by {rng.choice(names)}", f"disk {rng.randrange(90)} is {rng.choice(verbs)}", " ".join(rng.choices(names, k=rng.randrange(1, 6))), "", " ".join(["head"] * 7 + rng.choices(names, k=7))])
    some = [(k if k % 9 else None, "\n".join(line() for _ in range(rng.randrange(1, 7)))) for k in range(60)] + [(3, None), (4, "")]
    got = sorted(((r["doc_id"], r["text"]) for r in lines.drop_lines(spark.createDataFrame(some, "doc_id long, text string")).collect()), key=repr)
    want = sorted(((i, t) for (i, _), t in zip(some, lines.brute_force(some), strict=True)), key=repr)
    assert got == want and any(t != x for (_, t), x in zip(some, lines.brute_force(some), strict=True))


def test_line_digest_equals_sql(spark, tiny):
    import duckdb

    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS FROM '{tiny}/documents.parquet'")
    got = queries.op6(spark, tiny)
    want = con.sql(lines.oracle_sql())
    assert sorted(map(tuple, got.select(*want.columns).collect())) == sorted(want.fetchall())


def test_full_notices(spark):
    rng = random.Random(4)
    mit = next(t for t in licenses.NOTICES if t.label == "mit" and len(t.words) > 50)
    some = []
    for k, share in enumerate((1.0, 0.9, 0.82, 0.7, 0.4)):
        w = [x if rng.random() < share else f"zz{j}" for j, x in enumerate(mit.words)]
        some += [(k, f"file {k} " + " ".join(w) + " end"), (10 + k, " ".join(w[:60])), (20 + k, " ".join(sorted(w)))]
    got = {r["doc_id"]: tuple(r)[1:] for r in licenses.summary(licenses.scan(spark.createDataFrame(some, "doc_id long, text string"))).collect()}
    assert got == {i: licenses.brute_force(t) for i, t in some} and got[0][-1] == 1.0 and "mit" in got[0][5]


def test_licences(spark, docs, rows):
    extra = [(7001, "CC BY cc BY-nc 4.0 all rights reserved All Rights  reserved"), (7002, "Licensed under the Apache License, Version 2.0"), (7003, "by cc public license general"), (7004, "by nc 4 0")]
    d = docs.unionByName(spark.createDataFrame(extra, "doc_id long, text string"))
    got = {r["doc_id"]: tuple(r)[1:] for r in licenses.summary(licenses.scan(d)).collect()}
    assert got == {i: licenses.brute_force(t) for i, t in rows + extra}
    assert licenses.scan(none(spark)).count() == 0


def test_licence_with_its_rarest_words_changed(spark):
    full = "permission is hereby granted free of charge to any person obtaining a copy of this software"
    other = " ".join({"permission": "leave", "obtaining": "getting", "software": "program"}.get(w, w) for w in full.split())
    common = [(k, "is hereby granted free of charge to any person a copy of this") for k in range(2, 6)]
    some = [(1, other), *common]
    got = {r["doc_id"]: tuple(r)[1:] for r in licenses.summary(licenses.scan(spark.createDataFrame(some, "doc_id long, text string"))).collect()}
    assert got == {i: licenses.brute_force(t) for i, t in some} and "mit" in str(got[1])


def test_packing_round_trip(spark, docs, rows):
    import zlib

    from tokenizers import Tokenizer

    special = [(8001, "a<|endoftext|>B c"), (8002, "It's. DON'T, 3.14. x,y. İzmir ΣΑΣ é. \x85q r"), (8003, "日本語。テスト、 mixed. end,")]
    d = docs.unionByName(spark.createDataFrame(special, "doc_id long, text string"))
    path = queries.tokenizer_path()
    pieces = packing.pack_documents(d, path, with_ids=True).cache()
    t = Tokenizer.from_file(path)
    want = {i: t.encode(x or "", add_special_tokens=False).ids + [2] for i, x in rows + special}
    assert {r["doc_id"]: r["ids"] for r in packing.unpack(pieces).collect()} == want
    windows = {}
    for r in pieces.collect():
        assert r["ids_crc32"] == zlib.crc32(np.array(r["ids"], "<u4").tobytes()) and r["length"] == len(r["ids"])
        windows.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for w in windows.values():
        ends = 0
        for offset, length in sorted(w):
            assert offset == ends
            ends += length
        assert ends <= 4096
    assert packing.pack_documents(none(spark), path).count() == 0


def test_other_tokenizers_are_asked_for_whole_texts():
    from graftwork import _tokenizer_assets
    import pyarrow as pa
    from tokenizers import Tokenizer

    names = [f for f in os.listdir(os.path.dirname(queries.tokenizer_path())) if f.endswith(".json")]
    texts = ["The cat, the Dog. a\tb  c\nD", "It's. DON'T, 3.14. x,y.", "", " lead end."]
    for name in names:
        try:
            path = _tokenizer_assets.path(name)
            t = Tokenizer.from_file(path)
        except Exception:
            continue  # no tokenizer file
        ids, at = packing.WordCache(path).encode(pa.array(texts, pa.large_string()))
        assert [ids[a:z].tolist() for a, z in zip(at, at[1:], strict=False)] == [t.encode(x, add_special_tokens=False).ids for x in texts]
    assert packing.WordCache(queries.tokenizer_path()).cached


def test_words_are_learnt_once():
    """Whatever marks stand around a word, it is known; and what still fits is not forgotten."""
    import pyarrow as pa

    cache = packing.WordCache(queries.tokenizer_path(), most=200)
    start = set(cache.known)
    cache.encode(pa.array(["alpha beta (alpha) alpha&&& été*** #beta, alpha.beta [été] alpha-beta!"], pa.large_string()))
    assert {w for w in set(cache.known) - start if any(c.isalpha() for c in w)} == {"alpha", "beta", "été"}
    assert len({w for w in cache.known if len(w) > 1 and any(c.isalnum() for c in w) and not w.isalnum() and "'" not in w and w.isascii()}) == 0
    learnt, learn = [], cache._learn
    cache._learn = lambda *words: (learnt.append([list(w) for w in words]), learn(*words))
    words = pa.array([" ".join(f"{a}{b}" for a in "bcdfghjklm" for b in "aeiouy")], pa.large_string())
    for _ in range(3):
        cache.encode(words)
        cache.encode(pa.array([" ".join(f"x{a}{b}" for a in "bcdfghj" for b in "aeiouy")], pa.large_string()))
    assert len(learnt) == 2 and len(cache.known) <= 200


def test_words_as_the_tokenizer_has_them():
    import pyarrow as pa
    from tokenizers import Tokenizer

    path, rng = queries.tokenizer_path(), random.Random(8)
    t, cache, small = Tokenizer.from_file(path), packing.WordCache(path), packing.WordCache(path, most=300)
    ids, at = cache.encode(pa.array(marked := ["T\u0308.", "W\u030a x", "H\u0316\u0331"], pa.large_string()))
    assert [ids[a:z].tolist() for a, z in zip(at, at[1:], strict=False)] == [t.encode(x, add_special_tokens=False).ids for x in marked]
    some = [*"abZé÷×ÀßIİıſŉΣςǅ5²Ⅳªµ.,'`<=>|-_&*(!~ \t\n\x0b\x1c\x85\xa0\u0301\u0338\u0307\u200d\u3000日ก\u0e31각ᄀ한😀�\x00\xad", "'s", "'LL", "<|endoftext|>", "the", "Été", "<|", "'re."]
    for k in range(60):
        texts = ["".join(rng.choices(some[: len(some) - (4 if k % 2 else 0)], k=rng.randrange(0, 30))) for _ in range(60)]
        texts = [x if k % 3 else x.replace("<|", "") for x in texts] + ["", None]
        for c in (cache, small):
            assert c.cached
            ids, at = c.encode(pa.array(texts, pa.large_string()))
            got = [ids[a:z].tolist() for a, z in zip(at, at[1:], strict=False)]
            assert got == [t.encode(x or "", add_special_tokens=False).ids for x in texts]


def test_differencing():
    rng = random.Random(4)
    sizes = [rng.randrange(1, 1500) for _ in range(400)]
    parts = packing.pack(sizes)
    assert sorted(i for p in parts for i in p) == list(range(400))
    assert max(sum(sizes[i] for i in p) for p in parts) <= 4096 and len(parts) <= -(-sum(sizes) // 4096) + 2
    assert packing.pack([]) == [] and packing.pack([4096, 4096, 1]) and len(packing.pack([3000, 3000])) == 2


def test_suffix_arrays():
    rng = random.Random(1)
    for k in range(60):
        texts = [bytes(rng.choice(b"ab" if k % 2 else b"abcde") for _ in range(rng.randrange(0, 40))) for _ in range(5)] + [b"ab" * 20, b"a" * 30]
        at = np.concatenate([[0], np.cumsum([len(x) for x in texts])])
        got = suffixarrays.suffix_arrays(np.frombuffer(b"".join(texts), np.uint8).astype(np.int64), at).tolist()
        assert got == [at[j] + i for j, x in enumerate(texts) for i in sorted(range(len(x)), key=lambda i: x[i:])]


@pytest.mark.parametrize(("window", "dealt"), [(40, 64), (60, 4)])
def test_byte_substrings(spark, window, dealt):
    rng = random.Random(3)
    word = lambda n: "".join(rng.choice("abcdefghij ") for _ in range(n))
    passage = word(300)
    some = [(i, word(rng.randrange(0, 90)) + passage[rng.randrange(0, 40) : 300 - rng.randrange(0, 40)] + word(rng.randrange(0, 90))) for i in range(80)]
    some += [(2000, "a" * 700), (2001, "b" * 39), (2002, None), (2003, ""), (2004, "ab" * 300), (2005, "é" * 100 + "c"), (2006, "é" * 100 + "d"), (5, some[5][1]), (None, some[5][1])]
    d = spark.createDataFrame(some, "doc_id long, text string").repartition(3)
    got = bytededup.remove_repeats(d, window, dealt=dealt)
    assert sorted(map(tuple, got.collect()), key=repr) == sorted(bytededup.brute_force(some, window), key=repr)
    assert bytededup.remove_repeats(none(spark)).count() == 0


def test_top_k(spark):
    rng = np.random.default_rng(0)
    data = [(k, rng.normal(size=8).tolist()) for k in range(600)] + [(600, None), (601, [float("nan")] * 8), (602, [None] + [0.1] * 7), (603, [0.5] * 4), (604, []), (7, rng.normal(size=8).tolist())]
    v = spark.createDataFrame(data, "vec_id long, embedding array<double>")
    got = topk.exact_topk(v, v.where("vec_id % 50 = 1"), shard_rows=100, leaf=16, block_rows=5).collect()
    ok = [(i, np.floor(256 * np.array(x))) for i, x in data if x and len(x) == 8 and all(y is not None and np.isfinite(y) for y in x)]
    want = []
    for q, x in ok:
        if q % 50 == 1:
            best = sorted((-int(x @ y), i) for i, y in ok if i != q)[:5]
            want += [(q, r + 1, i, -s) for r, (s, i) in enumerate(best)]
    assert sorted(map(tuple, got)) == sorted(want)
    assert topk.exact_topk(v.limit(0), v.limit(0)).count() == 0
    assert topk.exact_topk(v, v.where("vec_id = 603")).count() == 0


def test_top_k_of_large_and_huge_vectors(spark):
    data = [(k, [1e6 * (k + 1), -3.0]) for k in range(8)] + [(20, [1e200, 0.0]), (21, [0.25, 0.25])]
    v = spark.createDataFrame(data, "vec_id long, embedding array<double>")
    got = sorted(map(tuple, topk.exact_topk(v, v.where("vec_id IN (0, 21)")).collect()))
    whole = {i: [int(np.floor(256 * x)) for x in e] for i, e in data}
    top = (1 << 63) - 1
    want = []
    for q in (0, 21):
        best = sorted((-min(top, sum(a * b for a, b in zip(whole[q], whole[i], strict=True))), i) for i in whole if i != q)[:5]
        want += [(q, r + 1, i, -s) for r, (s, i) in enumerate(best)]
    assert got == want


def test_boxes_are_pruned():
    rng = np.random.default_rng(3)
    x = np.floor(256 * np.concatenate([rng.normal(c, 0.05, (500, 4)) for c in (-3, 0, 3)]))
    q, best = np.floor(256 * np.full((2, 4), 1.0)), topk.Best(2, 5)
    opened = topk.search_shard(q, np.array([-1, -2]), x, np.arange(1500), best, 16)
    assert opened < 2 * 60 and sorted((-topk.products(q, x)[0]).tolist())[:5] == (-best.score[0]).tolist()


CLASH = ["_text", "_c0", "_k0", "k1", "k2", "h", "places", "hashes", "_drop", "_id", "_kept", "_gone", "gone", "_url", "allowed", "n_lines", "n_dropped", "score", "rejected", "_own_score", "_score", "id", "class_id", "row", "gram", "template", "doc"]


def test_clashing_names_pass_through(spark, tiny):
    base = spark.read.parquet(f"{tiny}/documents.parquet").limit(40)
    d = base.select("doc_id", "text", *[F.lit(i).alias(c) for i, c in enumerate(CLASH)])
    bench, labels = (spark.read.parquet(f"{tiny}/{n}.parquet") for n in ("benchmark", "labels"))
    outs = [neardup.keep_one(d), decontaminate.remove_contaminated(d, bench), toxicity.drop_toxic(d, labels), lines.drop_lines(d, counts=False)]
    for out in outs:
        assert out.columns == d.columns
        first = out.first()
        assert [first[c] for c in CLASH] == list(range(len(CLASH)))
    extra = ["doc_id", *CLASH]
    for out in (substrings.remove_repeats(d, keep=extra), bytededup.remove_repeats(d, keep=extra), decontaminate.find_matches(d, bench, keep=extra), licenses.scan(d, keep=extra), packing.pack_documents(d, queries.tokenizer_path(), keep=extra)):
        first = out.first()
        assert out.columns[: len(extra)] == extra and [first[1 + i] for i in range(len(CLASH))] == list(range(len(CLASH)))
    p = spark.createDataFrame([(1, "http://q.de/x")], "page_id long, url string").select("page_id", "url", *[F.lit(i).alias(c) for i, c in enumerate(CLASH)])
    assert urlfilter.keep_allowed(p).columns == p.columns
    assert lines.drop_lines(d).columns == [c for c in d.columns if c not in ("n_lines", "n_dropped")] + ["n_lines", "n_dropped"]


def test_very_long_texts(spark):
    """Texts of some MB, most of their words new."""
    rng = random.Random(2)
    word = lambda k: f"{chr(97 + k % 26)}{k * 7919 % 999983}"
    long = " ".join(word(k) for k in range(330_000))
    passage = " ".join(f"p{rng.randrange(10**6)}" for _ in range(60))
    some = [(1, long), (2, f"{passage} {long[:200_000]}"), (3, f"x {passage} y"), (4, f"{long} tail")]
    d = spark.createDataFrame(some, "doc_id long, text string")
    got = {r["doc_id"]: r for r in substrings.remove_repeats(d).collect()}
    assert got[1]["n_removed"] == got[1]["n_words"] == 330_000 and got[3]["n_removed"] == 60 and got[4]["n_words"] - got[4]["n_removed"] == 1
    byte = {r["doc_id"]: r for r in bytededup.remove_repeats(d).collect()}
    assert byte[1]["n_removed"] == len(long) and byte[3]["n_removed"] == len(passage) + 1 - (some[2][1][1 + 1 + len(passage)] != some[1][1][len(passage)])
    assert {r["doc_id"]: r["class_id"] for r in neardup.classes(d).collect()} == {1: 1, 2: 2, 3: 3, 4: 1}
    bench = spark.createDataFrame([(7, passage)], "item_id long, text string")
    assert {r["doc_id"]: r["n_hit"] for r in decontaminate.find_matches(d, bench).collect()} == {1: 0, 2: 60, 3: 60, 4: 0}
    assert {r["doc_id"]: r["n_words"] for r in licenses.scan(d).collect()} == {1: 330_000, 2: got[2]["n_words"], 3: 62, 4: 330_001}
    assert lines.drop_lines(d).count() == 4
    pieces = packing.pack_documents(d, queries.tokenizer_path())
    assert pieces.groupBy("doc_id").agg(F.sum("length").alias("n"), F.first("doc_tokens").alias("m")).where("n <> m").count() == 0


def test_byte_substrings_at_the_production_window(spark, tiny):
    some = [tuple(r) for r in spark.read.parquet(f"{tiny}/documents.parquet").select("doc_id", "text").orderBy("doc_id").limit(60).collect()]
    d = spark.createDataFrame(some, "doc_id long, text string")
    assert sorted(map(tuple, bytededup.remove_repeats(d).collect())) == sorted(bytededup.brute_force(some))


def test_hot_passages_and_copies(spark):
    """A third of all rows hold one passage, and a third are one text."""
    rng = random.Random(7)
    text = lambda n: " ".join(f"w{rng.randrange(10**6)}" for _ in range(n))
    passage, copy = text(50), text(90)
    some = [(k, f"{text(20)} {passage} {text(20)}" if k % 3 == 0 else copy if k % 3 == 1 else text(60)) for k in range(300)]
    d = spark.createDataFrame(some, "doc_id long, text string")
    assert sorted(map(tuple, substrings.remove_repeats(d).collect())) == sorted(substrings.brute_force(some))
    assert sorted(map(tuple, bytededup.remove_repeats(d, dealt=8).collect())) == sorted(bytededup.brute_force(some))


def test_url_model_by_shuffle_gives_the_same(spark, tiny):
    p = spark.read.parquet(f"{tiny}/pages.parquet").select("page_id", "url")
    one, two = (sorted((r["page_id"], r["verdict"], round(r["score"], 9)) for r in urlfilter.judge(p, broadcast_grams=k).collect()) for k in (500_000, 0))
    assert one == two


def test_toxicity_equals_plain_loops(spark, tiny):
    """Scores of the trained model by a direct reading of its definition, and the held-out accuracy of the query."""
    docs, labels = (spark.read.parquet(f"{tiny}/{n}.parquet") for n in ("documents", "labels"))
    model, cuts = toxicity.train(docs, labels)
    some = [tuple(r) for r in docs.select("doc_id", "text", "lang").orderBy("doc_id").limit(25).collect()] + [(-1, None, None), (-2, "", "en"), (-3, "one", "xx")]
    got = {r["doc_id"]: (r["score"], r["rejected"]) for r in toxicity.score(spark.createDataFrame(some, "doc_id long, text string, lang string"), model, cuts).collect()}
    import pyarrow as pa

    for i, text, lang in some:
        words, at = toxicity.word_slots(*toxicity.text_bytes(pa.array([text or ""], pa.string())), model.settings, toxicity.Roller())
        x = [np.concatenate([t[w[j]] for j, t in enumerate(model.tables)]) for w in words]
        total = model.bias
        for k, width in enumerate(model.settings.widths):
            for f in range(model.settings.filters):
                z = [sum(x[p + j] @ model.filters[k][j, :, f] for j in range(width) if p + j < len(x)) + model.biases[k][f] for p in range(len(x))]
                total += max([0.0, *z]) * model.weights[k * model.settings.filters + f] if z else 0.0
        assert got[i][0] == pytest.approx(float(toxicity.sigmoid(total)), abs=1e-4)
        assert got[i][1] == (got[i][0] >= cuts.get(lang, cuts[""]))


def test_pipeline_stages(spark, tiny):
    import corpus_pipeline as pipe

    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    columns, counts = docs.columns, []
    for name, stage in pipe.STAGES:
        docs = stage(spark, docs, tiny)
        docs = docs.cache()
        counts.append(docs.count())
        if name != "packing":
            assert docs.columns == columns
    assert counts[0] >= counts[1] >= counts[2] >= counts[3] > 0
    assert docs.select("doc_id").distinct().count() == counts[3]
    bench = spark.read.parquet(f"{tiny}/benchmark.parquet")
    kept = spark.read.parquet(f"{tiny}/documents.parquet").join(docs.select("doc_id").distinct(), "doc_id")
    assert decontaminate.find_matches(kept, bench).count() == counts[3]


def test_pipeline_stages_equal_brute_force(spark, tiny, tmp_path):
    import hashlib

    import corpus_pipeline as pipe
    import duckdb
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    out = [[tuple(r) for r in docs.select("doc_id", "text").collect()]]
    judged = toxicity.judge(docs.select("doc_id", "text", "lang"), spark.read.parquet(f"{tiny}/labels.parquet")).where("NOT rejected").collect()
    for k, (_, stage) in enumerate(pipe.STAGES[:4]):
        docs = stage(spark, docs, tiny)
        docs.write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        out.append([tuple(r) for r in docs.select("doc_id", "text").collect()])
    start, mild, cut, single, clean = out
    kept = {r["doc_id"] for r in judged}
    assert sorted(mild) == sorted(r for r in start if r[0] in kept)
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS FROM '{tmp_path}/0/*.parquet'")
    want = {r[0]: r[3] for r in con.sql(lines.oracle_sql()).fetchall()}
    assert {i: hashlib.sha256(t.encode()).hexdigest() for i, t in cut} == want
    tops = set(neardup.brute_force(cut).values())
    assert sorted(single) == sorted(r for r in cut if r[0] in tops)
    bench = spark.read.parquet(f"{tiny}/benchmark.parquet")
    hit = {w[0] for w in decontaminate.brute_force(single, [tuple(r) for r in bench.select("item_id", "text").collect()]) if w[-1]}
    assert sorted(clean) == sorted(r for r in single if r[0] not in hit)
    assert decontaminate.find_matches(docs, bench).where("n_hit > 0").count() == 0
    t = Tokenizer.from_file(queries.tokenizer_path())
    packed = pipe.pack(spark, docs, tiny).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    assert {r["doc_id"]: r["n"] for r in packed} == {i: len(t.encode(x or "", add_special_tokens=False).ids) + 1 for i, x in clean}
