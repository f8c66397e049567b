"""Contract columns and SQL of the registered queries."""

import os

import duckdb
import pytest

from taxomine.llm import registry

SF = "/root/testdata/sf0.001"
COLUMNS = {
    "op1": ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"], "op2": ["doc_id", "n_shingles", "component_id", "kept"], "op3": ["doc_id", "held_out", "lang_pred", "score"],
    "op4": ["doc_id", "size", "source_size", "target", "taken"], "op6": ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"],
    "op7": ["doc_id", "start", "n_tokens", "ids_crc32"], "op9": ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"], "op10": ["page_id", "host", "path", "rule", "verdict"],
}


def test_columns(spark):
    found = {name.split("_")[0]: (name, q) for name, q in registry.queries().items() if name.startswith("op")}
    assert set(found) == {f"op{i}" for i in range(1, 11)}
    for op, cols in COLUMNS.items():
        assert set(cols) <= set(found[op][1](spark, SF).columns), op


@pytest.mark.parametrize("name", list(registry.oracle_sql()))
def test_sql(spark, name):
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{SF}/{f}'")
    want = con.execute(registry.oracle_sql()[name])
    cols = [d[0] for d in want.description]
    found = registry.queries()[name](spark, SF)
    assert set(found.columns) == set(cols)
    got = found.select(cols).collect()
    assert sorted(map(repr, map(tuple, got))) == sorted(map(repr, want.fetchall()))
