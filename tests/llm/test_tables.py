"""Queries without SQL oracles against brute force on a whole given table."""

import hashlib

import duckdb
from test_native import brute_secrets
from test_simhash import brute_components, brute_fp
from test_suffix import brute

from probagg.llm import secret_scan, simhash_dedup, suffix_dedup

SF = "/root/testdata/sf0.001"


def table():
    return duckdb.sql(f"SELECT doc_id, text FROM '{SF}/documents.parquet' ORDER BY doc_id").fetchall()


def test_removed_bytes(spark):
    assert sorted(tuple(r) for r in suffix_dedup.query(spark, SF).collect()) == brute(table(), 50)


def test_base_secrets(spark):
    got = {r.doc_id: r.base_sha256 for r in secret_scan.query(spark, SF).collect()}
    assert got == {d: hashlib.sha256(brute_secrets(t).encode()).hexdigest() for d, t in table()}


def test_fingerprints_and_components(spark):
    rows = table()
    fps = [brute_fp(t, 3) for _, t in rows]
    want = brute_components([d for d, _ in rows], fps, 2)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash_dedup.query(spark, SF).collect()}
    assert got == {d: (f"{f:016x}", want[d]) for (d, _), f in zip(rows, fps)}
