"""Chat formatting, URL filters, exact top-k and the pipeline."""

import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from repsample.llm import chat_format, components, maxscore, url_filter
from repsample.llm.queries import RULES, oracle_sql, queries


def norm(pdf):
    return sorted(tuple(str(v) for v in r) for r in pdf[sorted(pdf.columns)].itertuples(index=False))


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_equals_sql(spark, duck, tiny, name):
    assert norm(queries()[name](spark, tiny).toPandas()) == norm(duck.execute(oracle_sql()[name]).df())


# ---- chat


def test_every_string_comes_back(spark):
    texts = ["", None, "<|im_end|>", "<\\|x", "<\\\\|", "a\nb\n", "<|im_start|>assistant\nok<|im_end|>\n", "é\U0001f600", "<", "<|", "|>", "\\<|"]
    rows = [(1, k, ["user", "assistant", "sys%0A\ntem", None][k % 4], t) for k, t in enumerate(texts)] + [(2, None, "user", "x"), (None, 1, "assistant", "y"), (3, 1, "user", "same"), (3, 1, "user", "same")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("parts", F.lit("clash"))
    made = chat_format.format_conversations(df, "conv_id", "turn", "role", chat_format.full_parts(F.col("text")))
    got = {r["conv_id"]: r for r in chat_format.read_back(made).collect()}
    assert [(t["role"], t["text"]) for t in got[1]["turns"]] == [(r or "", t or "") for _, _, r, t in rows[: len(texts)]]
    assert got[1]["learned"] == "".join(t or "" for _, _, r, t in rows[: len(texts)] if r == "assistant")
    assert len(got[3]["turns"]) == 2 and got[None]["learned"] == "y"
    out = {r["conv_id"]: r for r in chat_format.digests(chat_format.read_back(made)).collect()}
    assert out[2]["turns_sha256"] == hashlib.sha256(b"user\nx\n").hexdigest() and out[2]["loss_chars"] == 0
    assert chat_format.format_conversations(df.where("false"), "conv_id", "turn", "role", chat_format.full_parts(F.col("text"))).count() == 0


def test_parts_become_placeholders(spark):
    part = "struct<kind:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int>"
    parts = [("text", "see ", None, None, None, None, None), ("image", None, "i.png", 57, 28, None, None), ("audio", None, "a.wav", None, None, 1.01, None), (None, "plain", None, None, None, None, None)]
    rows = [(1, 0, "user", parts), (1, 1, "assistant", [("document", None, "d.pdf", None, None, None, 2), ("image", None, None, None, None, None, None)]), (1, 2, "user", None)]
    df = spark.createDataFrame(rows, f"conv_id long, turn long, role string, parts array<{part}>")
    r = chat_format.format_conversations(df, "conv_id", "turn", "role", F.col("parts")).first()
    assert r["formatted"] == "<|im_start|>user\nsee <|image:1|><|audio:2|>plain<|im_end|>\n<|im_start|>assistant\n<|document:3|><|image:4|><|im_end|>\n<|im_start|>user\n<|im_end|>\n"
    assert [tuple(a) for a in r["attachments"]] == [(1, "image", "i.png", 3), (2, "audio", "a.wav", 26), (3, "document", "d.pdf", 1280), (4, "image", None, 1)]
    assert [x["length"] for x in r["loss"]] == [-1, len("<|document:3|><|image:4|>"), -1]


def test_chat_plan_has_no_python(spark, tiny):
    plan = queries()["op2_chat_formatting"](spark, tiny)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


# ---- URL filters


def test_addresses_and_rules(spark):
    rows = [
        (1, "http://A.Example.NET/en/x?q"), (2, "https://example.net/de/"), (3, "http://x.org/fr/a#b"), (4, "http://org/fr/"), (5, "http://b.example.com/de/1"), (6, "no address"), (7, None), (8, "ftp://net"), (9, "http://evil-net/x"), (10, "a://b://c/d"), (11, "http://h?x/y"),
    ]
    df = spark.createDataFrame(rows, "page_id long, url string").withColumn("html", F.lit(None).cast("string")).withColumn("host", F.lit("clash"))
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judged(df, "page_id", "url", "html", RULES).collect()}
    assert got[1] == ("a.example.net", "/en/x", "example.net/en/", "allow") and got[2] == ("example.net", "/de/", "net/", "block")
    assert got[3][2:] == got[4][2:] == ("org/fr/", "allow") and got[5][2:] == ("example.com/de/", "block")
    assert got[6] == got[7] == ("", "", None, "allow") and got[8] == ("net", "", None, "allow") and got[9][2] is None
    assert got[10][:2] == ("b:", "//c/d") and got[11][:2] == ("h", "")
    assert url_filter.judged(df.where("false"), "page_id", "url", "html", RULES).count() == 0


def test_propagation_equals_brute_force(spark):
    edges = [("t", "a"), ("a", "b"), ("b", "t"), ("t", "c"), ("s", "x"), ("y", "x"), ("s", "y"), ("a", "y")]
    got = {(r["way"], r["host"]): r["score"] for r in url_filter.propagated(spark.createDataFrame(edges, "src string, dst string"), spark.createDataFrame([("trust", "t"), ("distrust", "x")], "way string, host string")).collect()}
    for way, seed, pairs in (("trust", "t", edges), ("distrust", "x", [(b, a) for a, b in edges])):
        score = {seed: 1.0}
        for _ in range(url_filter.ROUNDS):
            now = {seed: 1 - url_filter.DAMPING}
            for a, b in pairs:
                now[b] = now.get(b, 0) + url_filter.DAMPING * score.get(a, 0) / sum(x == a for x, _ in pairs)
            score = now
        assert {h: round(v, 9) for h, v in score.items() if v > 1e-9} == {h: round(v, 9) for (w, h), v in got.items() if w == way and v > 1e-9}


def test_links_decide_where_no_rule_does(spark):
    page = lambda i, host, to: (i, f"http://{host}/p", "".join(f'<A HREF="{x}">' for x in to))
    rows = [page(1, "bad.net", []), page(2, "farm.com", ["http://bad.net/x", "//BAD.net/y"]), page(3, "far.com", ["http://farm.com/"]), page(4, "plain.com", ["/own", "http://plain.com/z"]), (5, "http://good.org/fr/", '<a href=https://liked.com/>'), page(6, "liked.com", [])]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r["page_id"]: r["verdict"] for r in url_filter.judged(df, "page_id", "url", "html", RULES).collect()}
    assert got == {1: "block", 2: "block", 3: "block", 4: "allow", 5: "allow", 6: "allow"}


def test_a_blocked_hub_condemns_all_its_linkers(spark):
    rows = [(0, "http://hub.net/", None)] + [(i, f"http://l{i}.com/", '<a href="http://hub.net/">') for i in range(1, 301)]
    rows += [(301, "http://wide.com/", "".join(f'<a href="http://{h}/">' for h in ["hub.net", *(f"clean{k}.com" for k in range(40))]))]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r["page_id"]: r["verdict"] for r in url_filter.judged(df, "page_id", "url", "html", RULES).collect()}
    assert got == {i: "allow" if i == 301 else "block" for i in range(302)}


def test_link_targets_are_seeds_and_path_rules_keep_to_their_paths(spark):
    rows = [(1, "http://farm.com/", '<a href="http://never-crawled.net/x">'), (2, "http://part.example.com/de/1", None), (3, "http://part.example.com/clean", None), (4, "http://fan.com/", '<a href="http://part.example.com/clean">')]
    rows += [(5, "http://deep.com/", '<a href="http://example.com/de/9">')] + [(10 + i, f"http://part.example.com/clean/{i}", None) for i in range(10)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r["page_id"]: r["verdict"] for r in url_filter.judged(df, "page_id", "url", "html", RULES).collect()}
    assert got == {1: "block", 2: "block", 3: "allow", 4: "allow", 5: "block"} | {10 + i: "allow" for i in range(10)}


def test_components(spark):
    rng = np.random.default_rng(2)
    edges = [(i, i + 1) for i in range(100, 160)] + [(1, int(x)) for x in range(2, 40)] + [tuple(map(int, rng.integers(200, 260, 2))) for _ in range(30)]
    parent = {}

    def root(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a != b:
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    got = {r["node"]: r["comp"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: root(x) for x in list(parent)}
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


# ---- top-k


def brute_top(rows, k=5):
    import math

    good = [(i, [math.floor(256 * x) for x in v]) for i, v in rows if v and all(x is not None and math.isfinite(x) for x in v)]
    out = []
    for q, a in good:
        if q % 50 == 0:
            found = sorted(((-sum(x * y for x, y in zip(a, b, strict=True)), i) for i, b in good if i != q and len(a) == len(b)))[:k]
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(found)]
    return sorted(out)


def test_top_k_equals_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(5)
    rows = [(i, [float(np.float32(x)) for x in (rng.standard_normal(12) * rng.choice([0.01, 1, 30]))]) for i in range(700)]
    rows += [(700 + i, rows[i][1]) for i in range(60)] + [(900, None), (950, [None] * 12), (1000, [float("nan")] * 12), (1050, []), (1100, [1.0, 2.0, 3.0]), (1101, [1.0, -2.0, 3.0]), (1150, [float("inf")] * 12), (1200, [0.0] * 12), (1250, [1e6] * 12)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("shard", F.lit(3)).repartition(3)
    rows = [(r["vec_id"], r["embedding"]) for r in df.collect()]
    for size in (8192, 100):
        monkeypatch.setattr(maxscore, "SHARD_ROWS", size)
        monkeypatch.setattr(maxscore, "QUERY_ROWS", 7)
        terms = maxscore.quantised(df, "vec_id", "embedding")
        got = maxscore.top_k(terms, terms.where("vec % 50 = 0")).collect()
        assert sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in got) == brute_top(rows)
    none = maxscore.quantised(df.where("false"), "vec_id", "embedding")
    assert maxscore.top_k(none, none).count() == 0


def test_shards_and_queries_never_pass_the_driver(spark, monkeypatch):
    monkeypatch.setattr(maxscore, "SHARD_ROWS", 20)
    monkeypatch.setattr(maxscore, "QUERY_ROWS", 2)
    monkeypatch.setattr(maxscore, "SHELVES", 4)
    monkeypatch.setattr(maxscore, "PART_GROUPS", 3)
    rng = np.random.default_rng(6)
    rows = [(i, rng.standard_normal(4).tolist()) for i in range(1000)]
    terms = maxscore.quantised(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), "vec_id", "embedding")
    found = maxscore.top_k(terms, terms.where("vec % 50 = 0"))
    assert sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in found.collect()) == brute_top(rows)
    assert "Broadcast" not in found._jdf.queryExecution().executedPlan().toString()
    for low, high in ((-128, 127), (-129, 0), (0, 32768), (-(2**63), 2**63 - 1)):
        data = np.array([[low, high], [0, low]])
        assert maxscore.unpacked(maxscore.packed(data), 2).tolist() == data.tolist()


def test_weak_terms_are_not_traversed():
    rng = np.random.default_rng(1)
    data = np.concatenate([rng.integers(-256, 256, (4000, 4)), rng.integers(-3, 3, (4000, 60))], axis=1)
    shard = maxscore.Shard(np.arange(4000), data)
    query = data[7]
    best = shard.top(7, query, 5, float("-inf"))
    score = data @ query
    score[7] = -(10**9)
    order = np.lexsort((np.arange(4000), -score))[:5]
    assert best == [(int(score[i]), int(i)) for i in order]


# ---- pipeline


def test_pipeline_stage_by_stage(spark, tiny):
    import corpus_pipeline as p
    from repsample.llm import pii, quality_rules
    from tests.llm.test_text_operators import brute_components, check_packing

    docs = spark.read.parquet(f"{tiny}/documents.parquet").withColumn("extra", F.lit("kept"))
    (_, classify), (_, rules), (_, join), (_, clean), (_, pack) = p.STAGES
    assert [n for n, _ in p.STAGES] == ["quality classifier", "quality rules", "n-gram Jaccard join", "personal data", "best-fit packing"]
    one = classify(spark, docs, tiny).persist()
    assert one.columns == docs.columns and one.exceptAll(docs).count() == 0
    bad = spark.read.parquet(f"{tiny}/labels.parquet").where("quality = 0").join(one, "doc_id").count()
    assert bad <= 2
    two = rules(spark, one, tiny).persist()
    kept = {r["doc_id"] for r in quality_rules.judged(one, "doc_id", "text").where("kept").collect()}
    assert {r["doc_id"] for r in two.collect()} == kept
    three = join(spark, two, tiny).persist()
    wanted = {int(c) for _, _, c in brute_components([tuple(r) for r in two.select("doc_id", "text").collect()])}
    assert {r["doc_id"] for r in three.collect()} == wanted and three.columns == docs.columns
    four = clean(spark, three, tiny).persist()
    assert four.columns == docs.columns and four.schema == docs.schema or [f.dataType for f in four.schema] == [f.dataType for f in docs.schema]
    for r in four.collect():
        assert not any(c.strict for c in pii.candidates(r["text"])) or "<" in r["text"]
    five = pack(spark, four, tiny).collect()
    check_packing(five, (512, 1024, 2048, 4096, 8192), 8192)
    assert {r["doc_id"] for r in five} == wanted
    assert sorted(map(tuple, p.run(spark, tiny).collect()), key=str) == sorted(map(tuple, five), key=str)


def test_pipeline_edges(spark, odd, tiny):
    import corpus_pipeline as p

    docs = odd.withColumn("n_chars", F.length("text").cast("long"))
    for df in (docs, docs.where("false")):
        for name, stage in p.STAGES:
            out = stage(spark, df, tiny)
            assert out.columns == df.columns or name == "best-fit packing"
            rows = out.count()
            assert rows == 0 if df is not docs else rows >= 0
    assert p.STAGES[2][1](spark, docs, tiny).where("doc_id = 12").count() <= 1
