"""Rows without an id, and whole columns of nulls, go through every operator and come out again."""

import pytest

from llm import license_scan, matroska, near_dedup, packing, pii, prefix_bpe, quality_classifier, quality_rules, quotation, substring_dedup


@pytest.fixture(scope="module")
def rows(spark):
    text = " ".join(f"w{i % 70}" for i in range(90))
    data = [(None, text), (None, None), (1, text), (2, text), (3, None)]
    return spark.createDataFrame(data, "doc_id long, text string")


def paths():
    from llm import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


OPERATORS = {
    "media": lambda d: matroska.summaries(matroska.encode_texts(d)),
    "packing": lambda d: packing.pack_documents(d, paths()[0]),
    "bpe": lambda d: prefix_bpe.encode_column(d, *paths()[1:]),
    "near": lambda d: near_dedup.near_duplicates(d),
    "pii": pii.detect,
    "quality": quality_rules.with_quality,
    "classifier": lambda d: quality_classifier.score(d.na.fill({"text": ""}), None),
    "repeats": substring_dedup.repeated_windows,
    "licenses": license_scan.scan,
}


@pytest.mark.parametrize("name", OPERATORS)
def test_every_row_comes_out(rows, name):
    out = OPERATORS[name](rows).collect()
    assert sorted(str(r["doc_id"]) for r in out) == ["1", "2", "3", "None", "None"]
    if name == "near":
        assert {r["doc_id"]: r["component_id"] for r in out} == {None: None, 1: 1, 2: 1, 3: 3}
    if name == "repeats":
        assert [r["n_removed"] for r in out if r["doc_id"] == 2] == [90] and all(r["n_removed"] == 0 for r in out if r["doc_id"] != 2)


def test_stages_keep_rows_without_id(rows):
    assert near_dedup.deduplicate(rows).count() == 4 and substring_dedup.remove_repeats(rows).count() == 5 and pii.redact(rows).count() == 5


def test_messages_without_place(spark):
    frame = spark.createDataFrame([(None, None, None, "> a quoted line of text"), (1, 0, "user", "a quoted line of text"), (1, None, None, None)], "conv_id long, turn long, role string, text string")
    assert quotation.conversations(frame).count() == 3
