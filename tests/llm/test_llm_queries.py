"""The registered queries: those that SQL can express against it, all of them for their columns."""

import glob
import os

import duckdb
import pytest

pytest.importorskip("featshard.llm")

from featshard.llm import queries  # noqa: E402

COLUMNS = {
    "op1": {"doc_id", "n_shingles", "component_id", "kept"},
    "op2": {"doc_id", "start", "n_tokens", "ids_crc32"},
    "op3": {"doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"},
    "op4": {"doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"},
    "op6": {"doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"},
    "op7": {"conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"},
    "op8": {"doc_id", "n_bytes", "n_tokens", "over_limit"},
    "op9": {"page_id", "host", "path", "rule", "verdict"},
    "op10": {"doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"},
}


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_equals_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for f in glob.glob(f"{sf_dir}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM read_parquet('{f}')")
    want = con.execute(queries.oracle_sql()[name])
    columns = [c[0] for c in want.description]
    got = queries.queries()[name](spark, sf_dir)
    assert sorted(got.columns) == sorted(columns)
    assert sorted(map(tuple, got.select(*columns).collect()), key=str) == sorted(want.fetchall(), key=str)


@pytest.mark.parametrize("name", sorted(queries.queries()))
def test_columns(spark, sf_dir, name):
    got = queries.queries()[name](spark, sf_dir)
    assert COLUMNS.get(name.split("_")[0], {"doc_id"}) <= set(got.columns) and got.count() > 0
