import pytest

from pyspark.sql import functions as F

from approxdup.sources import views, xml
from approxdup.sources.dirty import TRUTH_OFFSET, DirtySource, make_dirty
from approxdup.sources.views import bib_documents

SAMPLE = '<inproceedings key="a/b"><author>Ann Bell</author><author> Cy Dee</author><title>On &amp; off.</title><year>1992</year><booktitle>Conf</booktitle></inproceedings>'


def test_record_is_parsed_and_trimmed(spark):
    df = spark.createDataFrame([(1, SAMPLE), (2, SAMPLE[:60]), (3, None)], "record_id long, xml string")
    r = xml.parse_records(df).collect()
    assert len(r) == 1 and r[0]["authors"] == ["Ann Bell", "Cy Dee"] and r[0]["title"] == "On & off." and r[0]["year"] == 1992 and r[0]["src_key"] == "a/b"
    assert [x["record_id"] for x in xml.syntax_errors(df).collect()] == [2]
    with pytest.raises(Exception):
        xml.parse_records(df, mode="FAILFAST").collect()


def test_latin_file(spark, tmp_path):
    (tmp_path / "f.xml").write_bytes(('<?xml version="1.0" encoding="ISO-8859-1"?><bib>' + SAMPLE.replace("Ann", "Änn") + "</bib>").encode("latin-1"))
    assert xml.read_xml(spark, str(tmp_path / "f.xml"), encoding="ISO-8859-1").first()["authors"][0] == "Änn Bell"


def test_dirty_copies_are_repeatable(spark, sf):
    records = bib_documents(spark, sf)
    a, b = (sorted((r["record_id"], r["title"], r["op"]) for r in make_dirty(x).collect()) for x in (records, records.repartition(7)))
    assert a == b
    copies = [r for r in a if r[0] >= TRUTH_OFFSET]
    assert 30 <= len(copies) <= 90 and {r[2] for r in copies} >= {"insert", "delete", "missing", "year"}


def test_generator_source(spark):
    spark.dataSource.register(DirtySource)
    df = spark.read.format("dirty_records").option("rows", 40).option("every", 4).load()
    assert df.count() == 50 and df.select("true_group").distinct().count() == 40


def test_first_and_last_words_are_those_of_the_whole_text(spark):
    """Long texts are taken apart at both ends only."""
    texts = [None, "", "12 !?", "one", "a b", "a-b c", "ünï cødé ß", "a 𝒳𝒴 b", "x " * 5, "  1a2b3c4d5e6f7g8h9i10j11k12l13m14n15o16p17q  ", "e\u0301t\u00e9 " * 40, "w " * 60_000 + "end", "." * 100_000 + "z"]
    docs = spark.createDataFrame(list(enumerate(texts)), "n int, text string")
    got = docs.select("text", views._first_words(F.col("text"), 16).alias("a"), views._last_words(F.col("text"), 6).alias("b"), views._words(F.col("text")).alias("w")).collect()
    assert all(r["a"] == r["w"][:16] and r["b"] == r["w"][-6:] for r in got)
    plan = views.bib_documents(spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "regexp_extract_all(coalesce(text#" not in plan
