"""The pipeline's stages against brute force on the small tables, and on odd rows."""

import re

import corpus_pipeline
import pytest
from pyspark.sql import functions as F

from earlyfold.llm import piece_codec, toxicity
from test_models import texts_of

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def ids(df):
    return sorted(r["doc_id"] for r in df.select("doc_id").collect())


def kept_of_groups(rows, percent):
    """Ids that stay: the least of each component of texts whose shingle sets are similar enough."""
    sets = []
    for _, t in rows:
        w = t.encode().lower().split()
        sets.append({tuple(w)} if 0 < len(w) < 5 else set(zip(w, w[1:], w[2:], w[3:], w[4:], strict=False)))
    parent = list(range(len(rows)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            if a and sets[j] and 100 * (n := len(a & sets[j])) >= percent * (len(a) + len(sets[j]) - n):
                parent[max(root(i), root(j))] = min(root(i), root(j))
    least = {}
    for i, (d, _) in enumerate(rows):
        least[root(i)] = min(least.get(root(i), d), d)
    return sorted(least.values())


def rejected(text):
    """The quality rules, word by word."""
    w = WORD.findall(text)
    lines = [x for x in text.split("\n") if WORD.search(x)]
    grams = list(zip(w, w[1:], w[2:], strict=False))
    places = {i + k for i, g in enumerate(grams) if grams.count(g) > 1 for k in range(3)} if len(grams) < 3000 else None
    if places is None:
        seen = {}
        for i, g in enumerate(grams):
            seen.setdefault(g, []).append(i)
        places = {i + k for at in seen.values() if len(at) > 1 for i in at for k in range(3)}
    chars, letters = sum(map(len, w)), [c for c in text if c.isalpha()]
    return (
        len(w) < 50 or 100 * len(places) > 50 * len(w) or 100 * sum(c in "#*$%&|<>" for c in text) > 10 * len(w)
        or 100 * (len(lines) - len(set(lines))) > 60 * len(lines) or chars > 40 * len(w) or chars < 2 * len(w)
        or (bool(letters) and 100 * sum(c.isupper() for c in letters) > 60 * len(letters))
    )


def test_stages_keep_the_columns_and_take_effect(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        before = docs
        path = f"{tmp_path}/{k}"
        out.write.parquet(path)
        docs = spark.read.parquet(path)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == columns
        if k == 0:
            labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
            gone = set(ids(before)) - set(ids(docs))
            assert sum(labels.get(i) == 0 for i in gone) <= 0.05 * len(labels)
        if k == 1:
            assert ids(docs) == sorted(i for i, t in texts_of(before) if not rejected(t))
        if k == 2:
            assert ids(docs) == kept_of_groups(texts_of(before), corpus_pipeline.PERCENT)
        if k == 3:
            # Whole texts, at most three of each, and each source's words within one text of its target.
            text, source = {}, {}
            for r in before.collect():
                text[r["doc_id"]], source[r["doc_id"]] = r["text"], r["source"]
            own, taken, times = {}, {}, {}
            for i, t in text.items():
                own[source[i]] = own.get(source[i], 0) + len(WORD.findall(t))
            for r in docs.collect():
                assert r["text"] == text[r["doc_id"]]
                times[r["doc_id"]] = times.get(r["doc_id"], 0) + 1
                taken[r["source"]] = taken.get(r["source"], 0) + len(WORD.findall(r["text"]))
            assert max(times.values()) <= 3
            weight = {s: i % 3 + 1 for i, s in enumerate(sorted(own))}
            left, capped, total = dict(weight), {}, sum(own.values())
            while True:
                share = {s: (total - sum(capped.values())) * w / sum(left.values()) for s, w in left.items()}
                over = [s for s in left if share[s] > 3 * own[s]]
                if not over:
                    break
                for s in over:
                    capped[s] = 3 * own[s]
                    del left[s]
            longest = {s: max(len(WORD.findall(t)) for i, t in text.items() if source[i] == s) for s in own}
            assert all(abs(taken.get(s, 0) - (capped | share)[s]) <= longest[s] for s in own)
        if k == 4:
            assert docs.count() == before.count() and docs.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]


ODD = "doc_id long, text string, lang string, source string, n_chars long, score double, kept boolean, n_words long, size long, target double, copy long, bucket string, n_tokens long, node long"


@pytest.fixture(scope="module")
def odd_docs(spark):
    prose = " ".join(f"word{i % 97} and some more prose {i}" for i in range(60))
    rows = [(1, prose), (1, prose), (2, prose), (3, None), (4, ""), (None, prose + " end"), (5, " ".join(f"long{i}" for i in range(200_000))), (6, "x" * 300_000)]
    return spark.createDataFrame([(i, t, None, None if i == 2 else "s", 0, 9.0, False, -1, -1, -1.0, -1, "b", -1, -1) for i, t in rows], ODD)


def test_stages_bear_odd_rows_and_clashing_columns(spark, sf, odd_docs):
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        out = stage(spark, odd_docs, sf)
        assert out.columns == odd_docs.columns
        rows = out.collect()
        assert all((r["score"], r["n_words"], r["size"], r["copy"], r["node"]) == (9.0, -1, -1, -1, -1) for r in rows)
        if k == 2:  # copies of 1 and 2 become one row; the null id is the last of its group
            assert sorted((r["doc_id"] for r in rows), key=str) == [1, 3, 4, 5, 6]
    assert corpus_pipeline.STAGES[-1][1](spark, odd_docs, sf).count() == odd_docs.count()


def test_toxicity_takes_ids_of_any_type(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(60).withColumn("doc_id", F.concat(F.lit("d"), "doc_id"))
    labels = spark.read.parquet(f"{sf}/labels.parquet").withColumn("doc_id", F.concat(F.lit("d"), "doc_id"))
    assert toxicity.op3_toxicity(docs, labels).count() == 60


def test_stages_bear_empty_tables(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("false")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, sf).isEmpty()


def test_run_is_the_stages_in_order(spark, sf):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "quality rules", "near-duplicates", "mixing", "piece encoding"]
    assert corpus_pipeline.run(spark, sf).count() > 0
    assert toxicity.THRESHOLD == 0.3 and piece_codec.CHECKED_ROWS > 0
