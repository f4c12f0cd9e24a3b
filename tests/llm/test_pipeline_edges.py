"""Pipeline stages on nulls in any column, repeated rows, clashing extra columns and empty tables."""

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, node int, root int, size int, sid int, n int, language string, host string, a int, b int, k1 int"
TEXT = "\n".join(f"the cat and dog number {i} with that thing and this house" for i in range(12))
NEAR = TEXT.replace("number 3 ", "number three ")
LONG = " ".join(f"word{i % 977}" for i in range(20_000))


def full(*row):
    return (*row, *[1] * 5, "x", "y", 1, 2, 3)


ROWS = [
    full(1, TEXT, "en", "s", 1),
    full(1, TEXT, "en", "s", 1),
    full(2, NEAR, "en", "s", 1),
    full(3, None, "en", "s", None),
    full(4, "", "en", None, 0),
    full(5, "the house and the garden with that old tree", None, None, None),
    full(None, "the house and the garden with that young tree", "en", "s", 1),
    full(6, LONG, "en", "t", 1),
    (None,) * 15,
]


@pytest.fixture(scope="module")
def stages():
    return dict(pytest.importorskip("corpus_pipeline").STAGES)


@pytest.mark.parametrize("name", ["language_id", "line_dedup", "near_duplicates", "source_mix", "sentencepiece"])
def test_stage_edges(spark, stages, name):
    docs = spark.createDataFrame(ROWS, SCHEMA)
    out = stages[name](spark, docs, "")
    got = out.collect()
    assert stages[name](spark, docs.limit(0), "").count() == 0
    if name == "sentencepiece":
        assert len(got) == len(ROWS)
        return
    assert out.columns == docs.columns
    ids = [r["doc_id"] for r in got]
    if name == "language_id":
        assert {1, 2} <= set(ids)
    if name == "line_dedup":
        kept = {r["doc_id"]: r["text"] for r in got if r["doc_id"] is not None}
        assert kept[1] == TEXT and kept[3] is None and kept[6] == LONG
        assert "number three" in kept[2] and "number 9 " not in kept[2]
    if name == "near_duplicates":
        # rows that agree in every column are a group of which one stays
        assert ids.count(1) == 1 and 2 not in ids and ids.count(None) == 2
    if name == "source_mix":
        assert sum(len((r["text"] or "").split()) for r in got if r["doc_id"] == 6) <= 2 * 20_000
