"""Repeated ids, null keys and columns that differ only beside the text."""

import collections

import numpy as np

from ranklens.llm import classlm, metricjoin, mixing, packing, warc
from ranklens.llm.common import shared_path
from tests.llm.fixtures import SCHEMA


def test_vectors_under_one_id_count_their_own_links(spark):
    a, b = [1.0, 0.0], [0.5, 3**0.5 / 2]  # 60 degrees apart
    data = [(1, a), (1, b), (2, a), (3, [0.0, -1.0])]
    frame = spark.createDataFrame([(i, v, 0) for i, v in data], "vec_id long, embedding array<double>, label int")
    got = sorted((r.vec_id, r.n_links, r.component_id) for r in metricjoin.link(frame).collect())
    assert got == [(1, 0, 1), (1, 1, 1), (2, 1, 1), (3, 0, 3)]


def test_a_null_id_is_another_row_than_id_0(spark):
    docs = spark.createDataFrame([(None, "same words here"), (0, "same words here"), (0, "same words here"), (5, "other words")], "doc_id long, text string")
    got = collections.Counter(r.doc_id for r in classlm.class_scores(docs).collect())
    assert got == {None: 1, 0: 2, 5: 1}


def test_the_mix_keeps_rows_that_differ_beside_the_text(spark):
    text = "some words of a text"
    rows = [(1, text, lang, "a", n, 1, "t", 2, 3, 4) for lang in ("en", "de") for n in (1, 2, None)] + [(2, None, None, None, 0, 1, "t", 2, 3, 4)] * 2
    docs = spark.createDataFrame(rows, SCHEMA)
    got = mixing.resample(docs)
    assert got.columns == docs.columns
    copies = {r["copies"] for r in mixing.mix(docs).where("doc_id = 1").collect()}
    assert copies == {1} and sorted(map(tuple, got.where("doc_id = 1").collect()), key=repr) == sorted(rows[:6], key=repr)


def test_ties_in_size_share_the_words(spark):
    docs = spark.createDataFrame([(i, "one two three", "a" if i < 300 else "b") for i in range(400)], "doc_id long, text string, source string")
    got = {r["source"]: (r["t"], r["target"]) for r in mixing.mix(docs).groupBy("source").agg({"taken": "sum", "target": "max"}).toDF("source", "t", "target").collect()}
    assert set(got) == {"a", "b"} and all(abs(t - target) <= 3 for t, target in got.values())


def test_places_hold_with_many_windows(spark, monkeypatch):
    monkeypatch.setattr(packing, "PER_WINDOW", 7)
    rng = np.random.default_rng(2)
    pieces = spark.createDataFrame([(i, 0, int(n)) for i, n in enumerate(rng.choice([3, 5, 9, 64], 500))], "doc_id long, piece int, length long")
    by = collections.defaultdict(list)
    for r in packing.pack(pieces, 64).collect():
        by[r.sequence_id].append((r.offset, r.length))
    assert sum(map(len, by.values())) == 500
    for places in by.values():
        ends = np.cumsum([n for _, n in sorted(places)])
        assert ends[-1] <= 64 and [o for o, _ in sorted(places)] == [0, *ends[:-1]]


def test_archives_are_normalised_and_read_by_many_tasks(spark):
    pages = spark.range(400).selectExpr("id as page_id", "concat('http://h/', id) as url", "repeat(md5(cast(id as string)), 400) as html").repartition(8)
    folder = shared_path(spark, "warc")
    index = warc.archive(pages, folder)
    assert index.select("file").distinct().count() == 8
    got = warc.read_records(index, f"{folder}/members")
    assert got.select("page_id").distinct().count() == 400


def test_empty_archives_have_no_records(spark):
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    folder = shared_path(spark, "warc")
    assert warc.read_records(warc.archive(pages, folder), f"{folder}/members").count() == 0
