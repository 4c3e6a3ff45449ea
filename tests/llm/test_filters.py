"""License scan, quality rules, mixing: SQL on the tables, and the cases that tables lack."""

import re

import duckdb
import pytest
from pyspark.sql import functions as F

from earlyfold.llm import license_scan, mixing, near_dedup, quality_rules, registry, topk_search

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word " * 3000
ROWS = [
    (1, None, "en", "a", 0), (2, "", None, None, None), (3, "   \n\t ", "en", "a", 3), (4, "Released under the MIT License. mit license", "en", "b", 9),
    (5, "GNU General  Public\nLicense; apache license", "en", "b", 9), (5, "GNU General  Public\nLicense; apache license", "en", "b", 9), (None, "mit license", "en", None, 1),
    (6, LONG, "en", "c", len(LONG)), (7, "a b c d e f", "en", "c", 11), (8, "A b C d e f", "fr", "c", 11), (9, "one", "en", "d", 3), (10, "é É ﬁ ｍit 👍", "en", "d", 3),
    (11, "\n".join(["same line here"] * 40), "en", "e", 0), (12, "x" * 20000, "en", "e", 0), (13, "Permission is hereby granted, free of charge, to any lucky person obtaining a copy of this software and associated documentation files", "en", "f", 0),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


@pytest.fixture(scope="module")
def duck(docs, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("docs"))
    docs.coalesce(1).write.mode("overwrite").parquet(path)
    c = duckdb.connect()
    c.execute(f"CREATE VIEW documents AS SELECT * FROM '{path}/*.parquet'")
    return c


def rows(xs):
    return sorted(map(repr, map(tuple, xs)))


@pytest.mark.parametrize("name", ["op1_license_scan", "op5_near_dedup", "op9_quality_cascade", "op10_curriculum_mix"])
def test_edge_cases_match_sql(spark, docs, duck, name, tmp_path):
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    df = registry.QUERIES[name](spark, str(tmp_path))
    cols = df.columns
    got = rows(df.collect())
    want = rows(duck.sql(f"SELECT {', '.join(cols)} FROM ({registry.ORACLE_SQL[name]})").fetchall())
    if name == "op5_near_dedup":  # SQL has no null-safe kept
        got, want = (sorted(x for x in y if "None" not in x) for y in (got, want))
    assert got == want


@pytest.mark.parametrize("fn", [license_scan.op1_license_scan, near_dedup.op5_near_dedup, quality_rules.op9_quality_cascade, mixing.op10_curriculum_mix])
def test_empty_table_and_clashing_columns(docs, fn):
    assert fn(docs.where("false")).isEmpty()
    names = "size digest words n_words kept label node key h score n_shingles position copies".split()
    assert fn(docs.withColumns({c: F.lit("x") for c in names})).count() == len(ROWS)


def test_notice_with_an_inserted_word_is_found(docs):
    found = {r["doc_id"]: r for r in license_scan.op1_license_scan(docs).collect()}
    assert found[13]["labels"] == "mit" and found[13]["n_base"] == 0 and 0.6 <= found[13]["score"] < 1
    assert (found[4]["n_base"], found[4]["first_word"], found[4]["last_word"]) == (2, 3, 5)


def test_mix_meets_targets_and_is_repeatable(docs):
    a, b = mixing.op10_curriculum_mix(docs), mixing.op10_curriculum_mix(docs)
    assert rows(a.collect()) == rows(b.collect())
    sources = {r["doc_id"]: r["source"] for r in docs.collect()}
    taken, target = {}, {}
    for r in a.collect():
        assert 0 <= r["taken"] <= 3 * r["size"]
        s = sources[r["doc_id"]] if r["doc_id"] is not None else None
        taken[s], target[s] = taken.get(s, 0) + r["taken"], r["target"]
    assert all(abs(taken[s] - target[s]) <= 1 for s in taken)
    assert abs(sum(target.values()) - sum(r["size"] for r in a.collect())) < 1e-6


def test_copies_hold_the_words_taken(docs):
    plan = mixing.mixing_plan(docs, docs.columns)
    taken = {r["doc_id"]: r["t"] for r in plan.groupBy("doc_id").agg(F.sum("taken").alias("t")).collect() if r["t"]}
    out = mixing.copies_in_order(plan, docs.columns)
    got = {}
    for r in out.collect():
        got[r["doc_id"]] = got.get(r["doc_id"], 0) + len(re.findall(r"[^\x20\x09-\x0D]+", r["text"]))
    assert got == taken and out.columns == docs.columns


def test_mix_takes_whole_texts_near_the_target(spark):
    data = [(i, f"{i}" + "\n\nw  w" * (5 + i % 40), s, 7) for i, s in enumerate(["a"] * 70 + ["b"] * 50 + ["c"] * 30)] + [(999, "\n".join(["long"] * 3000), "c", 7)]
    docs = spark.createDataFrame(data, "doc_id long, text string, source string, n_chars long")
    plan = mixing.mixing_plan(docs, docs.columns)
    by_source = {}
    for r in plan.collect():
        assert r["taken"] % r["size"] == 0 and r["taken"] <= 3 * r["size"]
        taken, target, largest = by_source.get(r["source"], (0, 0, 0))
        by_source[r["source"]] = (taken + r["taken"], r["target"], max(largest, r["size"]))
    assert all(abs(taken - target) <= largest / 2 + 1 for taken, target, largest in by_source.values())
    out = mixing.copies_in_order(plan, docs.columns).collect()
    assert {tuple(r) for r in out} <= set(data)  # line breaks and all
    assert len(out) == sum(r["taken"] // r["size"] for r in plan.collect())
    exact = mixing.op10_curriculum_mix(docs).collect()
    assert any(r["taken"] % r["size"] for r in exact)  # the targets do end inside texts here


def test_rule_order_never_changes_the_verdict(docs):
    rules = quality_rules.base_rules() | quality_rules.text_rules()
    m = quality_rules.measures(docs)
    a = m.select("doc_id", quality_rules.cascade(rules, list(rules)).alias("kept")).collect()
    b = m.select("doc_id", quality_rules.cascade(rules, list(rules)[::-1]).alias("kept")).collect()
    assert rows(a) == rows(b)
    assert {n for n, _, _ in quality_rules.order_rules(docs, rules)} == set(rules)


def test_rule_order_is_the_same_on_reruns_and_covers_all_rows(spark):
    rules = quality_rules.base_rules() | quality_rules.text_rules()
    prose = " ".join(f"word{i}" for i in range(60))
    odd = spark.range(4000).select(F.when(F.col("id") >= 3000, F.lit("#$% " * 60)).otherwise(F.lit(prose)).alias("text")).repartition(8)
    first = quality_rules.order_rules(odd, rules)
    assert first == quality_rules.order_rules(odd, rules)
    share = {name: rejected for name, _, rejected in first}
    assert 0.2 < share["symbols"] < 0.3 and share["few_words"] == 0  # the last rows are sampled like the first
    assert [x[0] for x in first[:2]] == ["symbols", "repeats"] and share["repeats"] == share["symbols"]  # equal shares: the cheaper first
    cost = {name: seconds for name, seconds, _ in first}
    assert max(cost, key=cost.get) == "repeats"


def test_cascade_keeps_the_rows_that_the_measures_keep(docs):
    clash = docs.withColumns({c: F.lit("x") for c in ("n_words", "kept", "words")})
    want = {repr(r["doc_id"]) for r in quality_rules.apply_rules(docs).where("kept").collect()}
    got = quality_rules.kept_rows(clash)
    assert {repr(r["doc_id"]) for r in got.collect()} == want and got.columns == clash.columns
    long = docs.withColumn("text", F.concat_ws(" ", F.transform(F.sequence(F.lit(0), F.lit(400000)), lambda i: F.concat(F.lit("w"), i))))  # 3 MB a text
    assert quality_rules.kept_rows(long.limit(2)).count() == 2
    assert quality_rules.kept_rows(docs.where("false")).isEmpty()


def test_planted_license_lines_are_found(spark):
    """Labels by plain search for the lines that the tables hold, not by the templates."""
    lines = {"gpl": "this work is licensed under the gnu general public license", "rights-reserved": "all rights reserved", "mit": "released under the mit license", "cc": "licensed under cc by-nc", "apache": "licensed under the apache license, version 2.0"}
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    found = {r["doc_id"]: set(r["labels"].split(",")) for r in license_scan.op1_license_scan(docs).collect()}
    want = [(r["doc_id"], label) for r in docs.where("text IS NOT NULL").collect() for label, line in lines.items() if line in r["text"].lower()]
    assert len(want) >= 20 and all(label in found[i] for i, label in want)
    notices = [r for r in license_scan.NOTICES if len(r[1].split()) >= 12]
    odd = [(i, " ".join(["lorem"] * 30 + w[:6] + ["inserted"] + w[6:] + ["ipsum"] * 30)) for i, w in enumerate(n[1].split() for n in notices)]
    got = {r["doc_id"]: r["labels"].split(",") for r in license_scan.op1_license_scan(spark.createDataFrame(odd, "doc_id long, text string")).collect()}
    assert all(label in got[i] for i, (label, _) in enumerate(notices))


def test_native_operators_run_no_python(docs):
    for fn in (license_scan.op1_license_scan, quality_rules.op9_quality_cascade, mixing.op10_curriculum_mix):
        plan = fn(docs.coalesce(1))._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|Arrow", plan.replace("ExistingRDD", ""))


def brute(vectors, query_of, k):
    out = []
    for q, v in vectors.items():
        if query_of(q):
            best = sorted((-sum(a * b for a, b in zip(v, w, strict=False)), i) for i, w in vectors.items() if i != q)[:k]
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(best)]
    return out


def test_top_k_on_ties_short_and_unfit_vectors(spark):
    import random

    r = random.Random(5)
    data = [(i, [r.uniform(-1, 1) for _ in range(6)]) for i in range(150)] + [(i, [0.5] * 6) for i in range(150, 260)]
    bad = [(300, None), (350, [1.0, None]), (400, [float("nan")] * 6), (450, [float("inf")] * 6)]
    df = spark.createDataFrame(data + bad + [(500, [0.25, 0.5])], "vec_id long, embedding array<double>").withColumn("label", F.lit(1))
    ints = {i: [int(256 * x // 1) for x in v] for i, v in data} | {500: [64, 128]}
    want = brute(ints, lambda q: q % 50 == 0, 5)
    for chunk in (8192, 16):
        got = topk_search.top_k(df, F.col("id") % 50 == 0, chunk=chunk, query_block=2)
        assert rows(got.collect()) == rows(want)
    assert topk_search.op2_vector_topk(df.where("false")).isEmpty()
    assert topk_search.op2_vector_topk(df.where("vec_id = 50")).isEmpty()
