"""Every operator and stage on an empty table, nulls in any column, empty and very long texts, repeated rows, and extra columns."""

import hashlib
import zlib

import pytest

from ringscan.llm import decontaminate, licenses, neardup, packing, pages, quality, substrings, tokens, toxicity, wordpiece

# columns of the caller whose names the operators use inside
SCHEMA = "doc_id long, text string, hits string, band int, key string, w string, sh2 string, lang string, source string, n_chars long"
LONG = "some long text of many words and lines\n" * 30_000
TEXTS = [(1, "plain words here"), (2, None), (3, ""), (4, " \n\t"), (5, LONG), (None, "no id"), (7, "plain words here"), (7, "plain words here"), (None, None), (9, "a" * 100_000)]


def rows(texts):
    return [(i, t, "x", None, "k", None, "s", "en", "here", None if t is None else len(t)) for i, t in texts]


@pytest.fixture(scope="module")
def many(spark):
    return spark.createDataFrame(rows(TEXTS), SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def ran(operator, docs, spark, tmp_path):
    labels = spark.createDataFrame([(1, None, 1), (None, 0, 0), (7, 0, None)], "doc_id long, quality int, toxic int")
    bench = spark.createDataFrame([(1, "plain words here"), (None, None), (2, "")], "item_id long, text string")
    folder = str(tmp_path / "shards")
    return {
        "op1": lambda: substrings.removed(docs),
        "op2": lambda: tokens.read_shards(tokens.write_shards(docs, folder), folder),
        "op3": lambda: decontaminate.scan(docs, bench),
        "op4": lambda: packing.packed(docs),
        "op5": lambda: licenses.scan(docs),
        "op6": lambda: neardup.components(docs),
        "op7": lambda: wordpiece.counted(docs),
        "op8": lambda: toxicity.scored(docs, labels),
        "op10": lambda: quality.judged(docs),
    }[operator]().collect()


OPERATORS = ["op1", "op2", "op3", "op4", "op5", "op6", "op7", "op8", "op10"]


@pytest.mark.parametrize("operator", OPERATORS)
def test_an_empty_table_gives_no_rows(spark, none, operator, tmp_path):
    assert ran(operator, none, spark, tmp_path) == []


@pytest.mark.parametrize("operator", OPERATORS)
def test_every_row_has_its_result(spark, many, operator, tmp_path):
    got = ran(operator, many, spark, tmp_path)
    ids = sorted((r.doc_id for r in got if operator != "op4" or r.start == 0), key=str)
    assert ids == sorted((i for i, _ in TEXTS), key=str)


def test_defined_results(spark, many, tmp_path):
    by = lambda operator: {r.doc_id: r for r in ran(operator, many, spark, tmp_path) if r.doc_id is not None}
    one = by("op1")
    assert (one[2].n_words, one[3].n_words, one[4].n_words) == (0, 0, 0) and one[2].kept_sha256 == hashlib.sha256(b"").hexdigest()
    assert one[5].n_removed == one[5].n_words and one[9].n_words == 1
    two = by("op2")
    assert two[2].n_tokens == two[3].n_tokens == 1 and two[2].ids_crc32 == zlib.crc32(bytes(4))
    assert two[1].ids_crc32 == two[7].ids_crc32
    assert by("op3")[1].n_hit == 3 and by("op3")[2].n_words == 0
    six = by("op6")
    assert [six[i].component_id for i in (1, 2, 3, 4, 7)] == [1, 2, 3, 4, 1] and six[2].n_shingles == 0
    ten = by("op10")
    assert ten[5].base_failed and ten[2].base_failed and not ten[2].kept and ten[9].word_chars == 100_000


def test_pages_edges(spark):
    schema = "page_id long, url string, html string, text string, place long, first string"
    assert pages.extracted(spark.createDataFrame([], schema)).collect() == []
    got = pages.extracted(spark.createDataFrame([(1, None, None, "x", 1, "y"), (None, "u", "", None, None, None), (3, "http://a/b", "<p>T</p>" * 30_000, None, 0, ""), (3, "http://a/b", "<p>T</p>" * 30_000, None, 0, ""), (4, "http://a/c", "<p" + "<b>" * 3, "", 2, "")], schema)).collect()
    found = sorted((r.page_id or 0, r.text) for r in got)
    assert found == [(0, ""), (1, ""), (3, " ".join("T" * 30_000)), (3, " ".join("T" * 30_000)), (4, found[4][1])]


STAGES = [toxicity.stage, neardup.stage, substrings.stage, decontaminate.stage]


@pytest.mark.parametrize("stage", STAGES)
def test_stages_keep_columns_and_empty_tables(spark, none, many, stage):
    sf = "/root/testdata/sf0.001"
    assert stage(spark, none, sf).columns == none.columns and stage(spark, none, sf).count() == 0
    kept = stage(spark, many, sf)
    assert kept.columns == many.columns
    ids = [r.doc_id for r in kept.select("doc_id").collect()]
    if stage is neardup.stage:
        assert sorted(i for i in ids if i is not None) == [1, 2, 3, 4, 5, 9]
    elif stage is not substrings.stage:
        assert len(ids) == len(TEXTS)


def test_rows_of_one_id_with_different_texts_do_not_mix(spark):
    a = " ".join(f"a{i}" for i in range(50))
    b = " ".join(f"b{i}" for i in range(50))
    docs = spark.createDataFrame(rows([(1, a), (1, b + " tail"), (2, "head " + b), (3, "short")]), SCHEMA)
    got = sorted((r.doc_id, r.n_words, r.n_removed) for r in substrings.removed(docs).collect())
    assert got == [(1, 50, 0), (1, 51, 50), (2, 51, 50), (3, 1, 0)]
    six = {(r.doc_id, r.n_shingles): r.component_id for r in neardup.components(docs).collect()}
    assert six == {(1, 46): 1, (1, 47): 1, (2, 47): 1, (3, 1): 3}
