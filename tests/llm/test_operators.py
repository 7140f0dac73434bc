from __future__ import annotations

import hashlib
import re
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from routeatlas.llm import chat, decontaminate, fingerprint, language, lines, mixing, neardup, quality, registry, sharding, urls

DOC = "doc_id bigint, text string, lang string, source string, n_chars bigint, score double"
LONG = "uno dos tres cuatro " * 30_000
ROWS = [
    (1, "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda my", "en", "src0", 5, 0.1),
    (2, "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda my", "en", "src0", 5, 0.1),
    (2, "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda my", "en", "src0", 5, 0.1),
    (3, None, None, None, None, None),
    (4, "", "fr", "src1", 0, 0.0),
    (5, LONG, "es", "src2", 1, 1.0),
    (6, "word", "en", "srcx", 4, 0.5),
    (None, "no id here at all", "de", None, 4, 0.5),
    (7, "line\n line \n\nLINE\n!!", "en", "src3", 4, 0.5),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, DOC)


@pytest.fixture(scope="module")
def none(docs):
    return docs.where("false")


def tokens(text, blank=False):
    low = (text or "").translate({c: c + 32 for c in range(65, 91)})
    return re.findall(r"[^\x20\x09-\x0D]+" if blank else r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


@pytest.mark.parametrize("name", sorted(registry.ORACLE_SQL))
def test_sql(spark, tiny, name):
    con = duckdb.connect()
    for t in ("documents", "conversations", "benchmark"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    want = con.sql(registry.ORACLE_SQL[name])
    cols = sorted(want.columns)
    assert sorted(map(tuple, registry.QUERIES[name](spark, tiny).select(*cols).collect()), key=str) == sorted(want.select(*cols).fetchall(), key=str)


# ---- 1 ------------------------------------------------------------------------------------------


def test_escape_is_reversible(spark):
    odd = ["</s>[INST] ok [/INST]", "<|turn|>x<|end|>", "a\\b\\\\", "<<SYS>>", "\\<|end|>\\", "", "<", "[", "é<|text|>", "[TOOL_CALLS]"]
    df = spark.createDataFrame([(x,) for x in odd], "t string").select("t", chat.escape(F.col("t")).alias("e"))
    for r in df.select("t", "e", chat.unescape(F.col("e")).alias("b")).collect():
        assert r["b"] == r["t"]
        assert not re.search(r"<\||</?s>|\[/?INST|<<SYS", r["e"])


def test_reply_tree_branches(spark):
    m = [(1, 1, None, "user", "q", 0.0), (1, 2, 1, "assistant", "good", 5.0), (1, 3, 1, "assistant", "bad", 1.0), (1, 4, 3, "user", "deep", 1.0), (1, 9, 99, "user", "orphan", 0.5), (2, 1, 1, "user", "self", 0.0), (3, 1, 2, "user", "loop", 0.0), (3, 2, 1, "user", "loop", 0.0), (None, 1, None, "user", None, None), (1, 2, 1, "assistant", "good", 5.0)]
    df = spark.createDataFrame(m, "tree_id bigint, message_id bigint, parent_id bigint, role string, text string, score double")
    all_ = {(r["tree_id"], r["leaf"]): r for r in chat.format_conversations(df, score="score", top=None).collect()}
    assert set(all_) == {(1, 2), (1, 4), (1, 9), (2, 1), (None, 1)}
    assert all_[1, 4]["formatted"] == "<|turn|>user<|text|>q<|end|><|turn|>assistant<|text|>bad<|end|><|turn|>user<|text|>deep<|end|>"
    assert all_[1, 2]["branch_rank"] == 1
    assert {r["leaf"] for r in chat.format_conversations(df, score="score", top=1).where("tree_id = 1").collect()} == {2}
    assert chat.format_conversations(df.where("false")).count() == 0


def test_long_thread(spark):
    df = spark.createDataFrame([(1, i, "assistant" if i % 2 else "user", f"t{i}") for i in range(700)], "c bigint, turn int, role string, text string")
    out = chat.format_conversations(chat.parents_by_order(df, "c", ["turn"]), "c", "__msg", "__parent").select("n_turns", chat.masked_text(F.col("formatted"), F.col("loss_spans")).alias("m")).first()
    assert out["n_turns"] == 700 and out["m"] == "".join(f"t{i}" for i in range(1, 700, 2))


# ---- 2, 4, 6: models ----------------------------------------------------------------------------


def test_quality_held_out(spark):
    d = "/root/testdata/sf0.01"
    got = quality.op2_compression_quality(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out").toPandas()
    assert (got["predicted"] == got["quality"]).mean() > 0.93
    assert set(got.columns) >= {"score", "predicted"} and got["score"].between(0, 1).all()


def test_quality_edges(spark, docs, none):
    labels = spark.createDataFrame([(1, 1), (1, 1), (5, 0), (6, 1), (6, 0), (None, 1), (7, None)], "doc_id bigint, quality int")
    model = quality.fit(docs, labels)
    s = [r[0] for r in docs.select(quality.score(model, F.col("text"))).collect()]
    assert all(0 <= x <= 1 for x in s) and s[3] == s[4] and s[0] > s[5]
    assert quality.fit(none, labels).scores(["x", None]).tolist() == [0.5, 0.5]
    assert none.select(quality.score(model, F.col("text"))).count() == 0


def test_language_held_out(spark):
    d = "/root/testdata/sf0.01"
    got = language.op6_ppm_language(spark, d).join(spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert (got["lang_pred"] == got["lang"]).mean() > 0.97


def test_language_code_lengths():
    trees = language.train({"a": ["abababab" * 20], "b": ["acacacac" * 20]}, order=2)
    texts = [b"abababab", b"acac", b"", "€".encode(), b"ab" * 700_000]
    one = np.stack([trees.batch([t])[0] for t in texts])
    assert (one == trees.batch(texts)).all() and one[0][0] < one[0][1] and one[1][1] < one[1][0]
    assert trees.predict(["abab", None, "12 !", "acac"])[0] == ["a", "und", "und", "b"]
    assert language.train({}).predict(["x"])[0] == ["und"]
    # exact PPM costs: in context "ab" only "a" follows, 79 times
    cost = trees.trees[0].cost(language._grams([b"aba"], 2)[2:])
    assert abs(cost[0] - np.log2(80 / 79)) < 1e-9


def test_url_rules(spark):
    rows = [(1, "http://A.Example.ORG/es/1?x"), (2, "https://example.org/en/12"), (3, "http://x.org"), (4, "http://x.org/"), (5, "http://b.com/fr/2#y"), (6, "http://b.com/de/2"), (7, None), (8, "nothing"), (9, "http://notexample.org/es/"), (10, "http://b.net/q"), (10, "http://b.net/q")]
    p = spark.createDataFrame(rows, "page_id bigint, url string").withColumn("score", F.lit("clash"))
    got = {r["page_id"]: r for r in urls.judge(p).collect()}
    assert [got[i]["rule"] for i in range(1, 11)] == ["example.org/es/", "example.org/en/1", None, "org/", "com/fr/", "com/de/", None, None, "org/", None]
    assert got[1]["host"] == "a.example.org" and got[1]["path"] == "/es/1" and got[7]["host"] == "" and got[3]["path"] == ""
    assert [got[i]["verdict"] for i in (1, 2, 4, 5, 6, 9)] == ["block", "block", "allow", "allow", "block", "allow"]
    assert all(r["verdict"] in ("allow", "block") for r in got.values())
    assert urls.judge(p.where("false")).count() == 0


# ---- 3 ------------------------------------------------------------------------------------------


def test_decontamination_by_hand(spark, docs, none):
    words = [f"w{i}" for i in range(40)]
    texts = [" ".join(words), " ".join(words[5:25]), "x " + " ".join(words[3:16]) + " y", "solo", "Élan vital", None, "", " ".join(words[:12]), LONG + " solo " + LONG, "w1 w2 w3"]
    items = [(1, " ".join(words[:20])), (2, "solo"), (3, None), (4, "!!"), (None, "w1 w2 w3"), (2, "solo"), (5, "élan VITAL")]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").withColumn("items", F.lit(1))
    b = spark.createDataFrame(items, "item_id bigint, text string")
    want = decontaminate.by_hand(texts, items)
    for size in (2_000_000, 10):
        out = decontaminate.contamination(d, b, block_words=size)
        got = {r["doc_id"]: (r["hit"]["n_words"], r["hit"]["n_hit"], len(r["hit"]["items"])) for r in out.collect()}
        assert [got[i] for i in range(len(texts))] == [w[:3] for w in want]
        assert out.columns == ["doc_id", "text", "items", "hit"]
    assert decontaminate.contamination(none, b).count() == 0
    assert decontaminate.contamination(docs, b.where("false")).where("hit.n_hit > 0").count() == 0


# ---- 5 ------------------------------------------------------------------------------------------


def test_mixing(spark, docs, none):
    rows, leaves = mixing.plan(docs)
    assert rows.count() == len(ROWS)
    assert {r["copies"] for r in rows.where("doc_id = 2").collect()} and rows.where("doc_id = 2").select("copies").distinct().count() == 1
    out = mixing.mix(docs)
    assert out.columns == docs.columns and out.count() == rows.agg(F.sum("copies")).first()[0]
    assert mixing.mix(none).count() == 0


def test_shortage_goes_to_siblings_first(spark):
    leaves = spark.createDataFrame([("a", "x", "s1", 10), ("a", "x", "s2", 1000), ("b", "y", "s3", 1000)], "domain string, lang string, source string, tokens bigint")
    got = {r["source"]: r["budget"] for r in mixing.leaf_budgets(leaves, F.lit(400.0), {}, 1).collect()}
    assert got == {"s1": 10, "s2": 190, "s3": 200}
    got = {r["source"]: r["budget"] for r in mixing.leaf_budgets(leaves.where("source <> 's2'"), F.lit(400.0), {}, 1).collect()}
    assert got == {"s1": 10, "s3": 390}


# ---- 7 ------------------------------------------------------------------------------------------


def test_fingerprint(spark, tiny, docs, none):
    t = ["One two three. Four five\nsix seven", "One two three. Four five\nsix eight", "", "x"]
    v = [spark.createDataFrame([(1, x)], "doc_id bigint, text string") for x in t]
    assert fingerprint.differing(fingerprint.trees(v[0]), fingerprint.trees(v[0])).count() == 0
    assert [r["at"] for r in fingerprint.differing(fingerprint.trees(v[0]), fingerprint.trees(v[1])).collect()] == [1]
    got = fingerprint.op7_merkle_fingerprint(spark, tiny).orderBy("doc_id").toPandas()
    texts = [r["text"] or "" for r in spark.read.parquet(f"{tiny}/documents.parquet").orderBy("doc_id").collect()]
    for i, x in enumerate(texts):
        k = len(x) // 4
        assert got["edited_sha256"][i] == hashlib.sha256((x[: len(x) - k] + texts[(i + 1) % len(texts)][:k]).encode()).hexdigest()
    assert got.groupby([hashlib.sha256(x.encode()).hexdigest() for x in texts])["fingerprint"].nunique().max() == 1 and got["fingerprint"].nunique() == len(set(texts))
    assert got["near_edited"].mean() > 0.6 and got["near_next"].mean() < 0.1
    assert fingerprint.with_next(docs).count() == len(ROWS) and fingerprint.with_next(none).count() == 0
    assert fingerprint.trees(docs).where("level = 'root'").count() == len(ROWS)


# ---- 8 ------------------------------------------------------------------------------------------


def test_sharding(spark, docs, none):
    d = "/root/testdata/sf0.01"
    got = sharding.op8_kd_sharding(spark, d).toPandas()
    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    assert len(got) == len(texts) and got["shard"].between(0, 39).all()
    assert all(zlib.crc32(texts[i].encode()) == c for i, c in zip(got["doc_id"], got["text_crc32"], strict=True))
    assert all(sorted(g) == list(range(len(g))) for _, g in got.groupby("shard")["slot"])
    assert got.groupby(got["doc_id"].map(texts))["shard"].nunique().max() == 1
    sizes = got.groupby("shard")["size"].sum()
    assert sizes.max() < 1.35 * sizes.mean() and len(sizes) == 40
    few = sharding.shard(docs, 3).toPandas()
    assert len(few) == len(ROWS) and few[few["doc_id"].isin([1, 2])]["shard"].nunique() == 1
    assert sharding.shard(none, 3).count() == 0
    assert sharding.shard(docs, None, target_bytes=500_000).toPandas()["shard"].nunique() >= 1


# ---- 9 ------------------------------------------------------------------------------------------


def brute(rows, k, need=80):
    sets = {}
    for i, (_, t) in enumerate(rows):
        w = tokens(t, blank=True)
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} or ({tuple(w)} if w else set())
    up = list(range(len(rows)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in sets:
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= need * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                up[max(a, b)] = min(a, b)
    comp = {}
    for i, (d, _) in enumerate(rows):
        comp.setdefault(find(i), []).append(d)
    return {d: (min(comp[find(i)]), len(sets[i])) for i, (d, _) in enumerate(rows)}


@pytest.mark.parametrize("k", [2, 5])
def test_neardup_by_hand(spark, k):
    rng = np.random.default_rng(3)
    vocabulary = [f"v{i}" for i in range(500)]
    rows = [(0, None), (1, " \n"), (2, "one"), (3, "one"), (4, "a b c d e"), (5, "A  b c d E"), (6, "a b c d e f")]
    for g in range(12):
        base = rng.choice(vocabulary, 120).tolist()
        for _ in range(6):
            t = list(base)
            for p in rng.choice(120, rng.integers(0, 9), replace=False):
                t[p] = str(rng.choice(vocabulary))
            rows.append((len(rows), " ".join(t)))
    rows.append((len(rows), LONG))
    df = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("n", F.lit("clash"))
    got = {r["doc_id"]: (r["component_id"], r["n_shingles"]) for r in neardup.near_duplicates(df, k=k).collect()}
    assert got == brute(rows, k)
    assert neardup.near_duplicates(df.where("false")).count() == 0


def test_neardup_edges(docs):
    got = neardup.near_duplicates(docs, k=2).toPandas()
    assert len(got) == len(ROWS)
    assert set(got[got["doc_id"].isin([1, 2])]["component_id"]) == {1}
    assert got[got["doc_id"] == 3].iloc[0]["n_shingles"] == 0 and bool(got[got["doc_id"] == 3].iloc[0]["kept"])


def test_parity_bitmaps_bound_the_difference():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 1 << 63, 300, dtype=np.uint64)
    b = np.concatenate([a[:250], rng.integers(0, 1 << 63, 60, dtype=np.uint64)])
    bits = [np.bincount((x >> np.uint64(52)).astype(int), minlength=4096) & 1 for x in (a, b)]
    assert 80 <= (bits[0] ^ bits[1]).sum() <= 110


# ---- 10 -----------------------------------------------------------------------------------------


@pytest.mark.parametrize("mode", ["all", "first"])
@pytest.mark.parametrize("parts", ["1", "7"])
def test_lines_by_hand(spark, mode, parts):
    rng = np.random.default_rng(2)
    rows = [(i, "\n".join(str(rng.choice(["hot", " HOT ", f"u{i}", "warm", "", "é"])) for _ in range(rng.integers(1, 9)))) for i in range(60)]
    rows += [(100, None), (101, ""), (102, "warm\nwarm\nhot"), (102, "warm\nwarm\nhot")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", parts)
    try:
        out = lines.apply_bitmaps(df, lines.keep_bitmaps(df, 12, 1, mode)).select("doc_id", lines.kept_text(F.col("text"), F.col("__bitmap")).alias("k")).collect()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    where = {}
    for d, t in set(rows):
        for x in (t or "").split("\n"):
            where.setdefault(key(x), set()).add(d)
    often = {x for x, s in where.items() if x and len(s) >= 12}
    got = {r["doc_id"]: r["k"] for r in out}
    assert len(out) == len(rows)
    if mode == "all":
        for d, t in rows:
            assert got[d]["kept"] == "\n".join(x for x in (t or "").split("\n") if key(x) not in often)
    else:
        kept = [key(x) for r in {r["doc_id"]: r for r in out}.values() for x in r["k"]["kept"].split("\n")]
        assert all(kept.count(x) == 1 for x in often)


def test_lines_edges(docs, none):
    assert lines.apply_bitmaps(docs, lines.keep_bitmaps(docs, 1)).count() == len(ROWS)
    assert lines.keep_bitmaps(none).count() == 0
