"""The pipeline's stages, each against what it says it does to its input."""

import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as p
from coldstore.llm.queries import ORACLES, QUERIES
from coldstore.runtime import written


@pytest.fixture(scope="module")
def stages(spark, data):
    out = [spark.read.parquet(f"{data}/documents.parquet")]
    for _, f in p.STAGES:
        out.append(written(f(spark, out[-1], data), "stage"))
    return out


def test_shape(stages):
    assert [n for n, _ in p.STAGES] == ["quality classifier", "line dedup", "n-gram Jaccard join", "mixing sources", "byte-level BPE"]
    assert all(s.columns == stages[0].columns for s in stages[:-1])


def test_quality_keeps_good_documents(spark, stages, data):
    labels = spark.read.parquet(f"{data}/labels.parquet").where("quality = 1")
    good = stages[0].join(labels, "doc_id", "left_semi")
    assert good.join(stages[1], "doc_id", "left_anti").count() <= 0.03 * good.count()
    assert stages[1].exceptAll(stages[0]).count() == 0


def test_lines_are_gone(stages):
    def runs(df):
        seen = Counter()
        for r in df.collect():
            full = [x for x in (r["text"] or "").split("\n") if x.strip(" \t\r\x0b\x0c")]
            seen.update(zip(full, full[1:], strict=False))
        return seen

    before, after = runs(stages[1]), runs(stages[2])
    assert any(n > 1 for n in before.values())
    assert sum(n - 1 for n in after.values()) < sum(n - 1 for n in before.values())
    assert all(r["n_chars"] == len(r["text"]) for r in stages[2].where("text IS NOT NULL").collect())


def test_a_line_between_unique_lines_goes(spark, stages, data):
    rows = [(i, f"start {i}\nAll rights reserved.\nend {i}", "en", "s1", None) for i in range(4)] + [(9, "All rights reserved.", "en", "s1", None)]
    docs = spark.createDataFrame(rows, stages[0].schema)
    got = {r["doc_id"]: r["text"] for r in p.drop_repeated_lines(spark, docs, data).collect()}
    assert got == {0: rows[0][1]} | {i: f"start {i}\nend {i}" for i in range(1, 4)}
    full = [x for r in stages[2].collect() for x in (r["text"] or "").split("\n") if x.strip(" \t\r\x0b\x0c")]
    assert len(full) == len(set(full))


def test_one_document_of_each_group_stays(stages):
    from test_ops import groups, shingles

    rows = [(r["doc_id"], r["text"]) for r in stages[2].collect()]
    sets = [shingles(t) for _, t in rows]
    _, comp = groups(rows, sets)
    want = {r[0] for r, s, c in zip(rows, sets, comp, strict=True) if not s or r[0] == c}
    assert {r["doc_id"] for r in stages[3].collect()} == want


def test_mix_repeats_whole_documents(stages):
    before, after = {r["doc_id"]: r for r in stages[3].collect()}, Counter(r["doc_id"] for r in stages[4].collect())
    assert set(after) <= set(before) and set(after.values()) <= {1, 2}
    word = re.compile(r"[^\x20\x09-\x0D]+")
    size = {i: len(word.findall(r["text"] or "")) for i, r in before.items()}
    assert sum(size[i] * n for i, n in after.items()) == pytest.approx(1.5 * sum(size.values()), rel=0.05)


def test_tokens_decode_to_the_text(stages):
    assert stages[5].count() == stages[4].count() and stages[5].where(~F.col("round_trip")).count() == 0


def test_run_equals_the_stages(spark, data, stages):
    got = Counter((r["doc_id"], r["n_tokens"]) for r in p.run(spark, data).collect())
    assert got == Counter((r["doc_id"], r["n_tokens"]) for r in stages[5].collect())


CLASH = {"d": 1, "k": "k", "lines": 2, "text_key": 3, "kept": "x", "removed": 4, "starts": 5, "__id": 6, "__copies": 7, "row": 8, "size": 9, "family": 10, "o": 11, "p": 12}


def test_odd_rows_and_clashing_names(spark, stages, data):
    """Nulls, empty and long texts, repeated rows, shared doc_ids and columns of any name, against brute force."""
    from test_ops import corpus, groups, shingles

    rows = [*corpus(7, 40), (700, "long " * 20_000, "en", "s1", 100_000), (1, None, "en", None, None)]
    docs = spark.createDataFrame(rows, stages[0].schema).withColumns({k: F.lit(v) for k, v in CLASH.items()}).repartition(3)
    out = p.drop_near_duplicates(spark, docs, data)
    assert out.columns == docs.columns
    _, comp = groups(rows, [shingles(r[1]) for r in rows])
    got = Counter((r["doc_id"], r["text"]) for r in out.collect())
    sets = [shingles(r[1]) for r in rows]
    for i, (r, s) in enumerate(zip(rows, sets, strict=True)):
        if not s:
            assert got[r[0], r[1]] == sum((x[0], x[1]) == (r[0], r[1]) for x in rows)  # linked with nothing
        else:  # one row of each group of links stays, of least doc_id
            near = [x for x, t in zip(rows, sets, strict=True) if t and 100 * len(s & t) >= 75 * len(s | t)]
            if len(near) == 1:
                assert got[r[0], r[1]] == 1
            elif all(x[0] is not None for x in near) and comp[i] != r[0]:
                assert got[r[0], r[1]] == 0
    assert all(n == 1 for (_, t), n in got.items() if shingles(t))
    for _, stage in p.STAGES[1:4]:
        assert stage(spark, docs, data).columns == docs.columns
    assert p.tokenize(spark, docs, data).where(~F.col("round_trip")).count() == 0


def test_a_row_that_shares_a_near_copys_id_stays(spark, stages, data):
    a, b = " ".join(f"w{i}" for i in range(60)), " ".join(f"v{i}" for i in range(60))
    docs = spark.createDataFrame([(1, a, "en", "s", None), (5, a + " end", "en", "s", None), (5, b, "en", "s", None), (6, b, "en", "s", None), (6, b, "de", "s", None)], stages[0].schema)
    assert sorted((r["doc_id"], r["text"]) for r in p.drop_near_duplicates(spark, docs, data).collect()) == [(1, a), (5, b)]


def test_empty_table(spark, stages, data):
    docs = spark.createDataFrame([], stages[0].schema)
    for _, stage in p.STAGES:
        docs = stage(spark, docs, data)
    assert docs.count() == 0


def test_registered():
    assert {q.split("_")[0] for q in QUERIES} == {f"op{i}" for i in range(1, 11)} | {"pipeline"} and set(ORACLES) <= set(QUERIES)
