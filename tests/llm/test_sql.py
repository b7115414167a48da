"""The operators against their SQL, on the odd corpus and on the given tables."""

import duckdb
import pytest

from mfblocks.llm import jaccard, suffix
from mfblocks.llm.queries import ORACLE, QUERIES


def answers(con, name):
    found = con.execute(ORACLE[name])
    return [c[0] for c in found.description], found.fetchall()


def same(df, columns, rows):
    assert sorted(df.columns) == sorted(columns)
    assert sorted((tuple(r[c] for c in columns) for r in df.collect()), key=repr) == sorted(rows, key=repr)


@pytest.mark.parametrize("name", ORACLE)
def test_given_tables(spark, tiny, name):
    con = duckdb.connect()
    for table in ("documents", "embeddings"):
        con.execute(f"create view {table} as select * from read_parquet('{tiny}/{table}.parquet')")
    same(QUERIES[name](spark, tiny), *answers(con, name))


@pytest.mark.parametrize("name", ["op2_suffix_dedup", "op4_jaccard_join"])
def test_odd_texts(docs, corpus, name):
    con = duckdb.connect()
    con.execute("create table documents (doc_id bigint, text varchar)")
    con.executemany("insert into documents values (?, ?)", [r[:2] for r in corpus])
    found = suffix.repeated_bytes(docs) if name == "op2_suffix_dedup" else jaccard.near_duplicates(docs).select("doc_id", "n_shingles", "component_id")
    same(found, *answers(con, name))
