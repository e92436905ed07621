"""Stages of the corpus pipeline: odd rows through each, brute force where a loop can say what is right."""

import re

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from sitegraph.llm import decontaminate, pii_crf
from sitegraph.session import materialize

SF = "/root/testdata/sf0.001"
ODD = "doc_id long, text string, lang string, source string, n_chars long, p string, cid long"
LONG = " ".join(f"word{i % 977} the" for i in range(30_000))


@pytest.fixture(scope="module")
def corpus(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and very long texts, repeated rows, one id for two texts, columns of clashing names."""
    t = [(1, None), (2, ""), (3, " \n "), (4, "...!!! 12"), (5, "The same text of a few words here."), (6, "The same text of a few words here."), (6, "The same text of a few words here."), (7, "La"), (8, LONG), (None, "A text without an id is still a text."), (None, None), (9, "One id for this text of words"), (9, "and also for that other one here")]
    return spark.createDataFrame([(i, x, None, None, None, "clash", 7) for i, x in t], ODD).repartition(2)


def test_stages_take_odd_rows(spark, odd, corpus):
    none = odd.limit(0)
    for name, stage in cp.STAGES:
        got = materialize(stage(spark, odd, SF), f"odd-{name}")
        assert got.columns[:5] == cp.COLUMNS and got.count() <= odd.count()
        assert stage(spark, none, SF).count() == 0
        texts = sorted(str(r["text"])[:40] for r in got.collect())
        if name == "near_duplicates":  # 5, 6 and 6 are one text; ids alone tell rows apart
            assert texts.count("The same text of a few words here.") == 1 and len(texts) == 11
        elif name in ("decontamination", "personal_data", "mixing"):
            assert len(texts) == odd.count()
    labelled = corpus.select(*cp.COLUMNS).unionByName(odd.select(*cp.COLUMNS))
    kept = materialize(cp.language_id(spark, labelled, SF), "odd-language")
    assert kept.filter("text is null or trim(text) = ''").count() == 0 and kept.filter("doc_id = 8").count() >= 1


def test_near_duplicates_brute_force(spark, corpus):
    own = corpus.filter("doc_id < 80").select(*cp.COLUMNS)
    rows = [(r["doc_id"], r["text"]) for r in own.collect()]
    sets = []
    for _, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    up = {i: i for i in range(len(rows))}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                up[max(find(i), find(j), key=lambda k: rows[k][0])] = min(find(i), find(j), key=lambda k: rows[k][0])
    want = {rows[find(i)][0] for i in range(len(rows))}
    assert {r["doc_id"] for r in cp.near_duplicates(spark, own, SF).collect()} == want


def test_decontamination_and_redaction(spark, corpus):
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    item = bench.orderBy("item_id").first()["text"]
    d = spark.createDataFrame([(1, f"Before it {item} and after", None, None, None), (None, item, None, None, None), (2, "Write to ann.lee@mail.org from 10.0.0.1 or not", "en", "web", 47)], "doc_id long, text string, lang string, source string, n_chars long")
    left = cp.decontamination(spark, d, SF).collect()
    assert [r["doc_id"] for r in left] == [2]
    hits = {r["doc_id"] for r in decontaminate.contaminated(corpus, bench).select("doc_id").distinct().collect()}
    assert {r["doc_id"] for r in cp.decontamination(spark, corpus, SF).collect()} == {r["doc_id"] for r in corpus.collect()} - hits
    (r,) = cp.personal_data(spark, d.filter("doc_id = 2"), SF).collect()
    assert r["text"] == "Write to [EMAIL] from [IP] or not" and r["n_chars"] == len(r["text"])
    for r in cp.personal_data(spark, corpus.filter("doc_id < 60"), SF).collect():
        assert not pii_crf.base_spans(r["text"] or "")


def test_run(spark, corpus):
    got = cp.run(spark, SF)
    out = got.collect()
    ids = [r["doc_id"] for r in out]
    assert len(ids) == len(set(ids)) and set(ids) <= {r["doc_id"] for r in corpus.collect()}
    assert all(r["text"] for r in out) and all(r["rate"] >= 0 and r["copies"] >= 0 for r in out)
    total = got.agg(F.sum("n_tokens").alias("t"), F.sum(F.col("rate") * F.col("n_tokens")).alias("m")).first()
    assert total["m"] == pytest.approx(total["t"], rel=0.01)
