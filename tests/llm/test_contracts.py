"""The registered queries against plain versions, libraries and SQL, over a whole small table."""

import base64
import hashlib
import zlib

import brute
import duckdb
import numpy as np
from approxsub import _tokenizer_assets
import pytest
import tiktoken
from tokenizers import Tokenizer

from approxsub.llm import queries


@pytest.fixture(scope="module")
def docs(sf):
    return duckdb.sql(f"SELECT doc_id, text FROM '{sf}/documents.parquet' ORDER BY doc_id").fetchall()


def result(spark, sf, name):
    return queries.QUERIES[name](spark, sf).orderBy("doc_id").collect()


def test_toxicity_separates_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    labels = dict(duckdb.sql(f"SELECT doc_id, toxic FROM '{sf}/labels.parquet'").fetchall())
    rows = result(spark, sf, "op1_toxicity")
    assert len(rows) == duckdb.sql(f"SELECT count(*) FROM '{sf}/documents.parquet'").fetchall()[0][0]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in rows)
    held = [(r.score, labels[r.doc_id]) for r in rows if r.held_out and r.doc_id in labels]
    pos, neg = [s for s, y in held if y], [s for s, y in held if not y]
    auc = np.mean([(a > b) + (a == b) / 2 for a in pos for b in neg])
    assert auc > 0.9
    assert np.mean([s >= 0.5 for s in pos]) > 0.75 and np.mean([s >= 0.5 for s in neg]) < 0.02


def test_quality_counts(spark, sf, docs):
    rows = result(spark, sf, "op2_quality")
    assert [(r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in rows] == [brute.quality(t) for _, t in docs]
    assert not any(r.kept and r.base_failed for r in rows)


def test_token_files(spark, sf, docs):
    model = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    at, want = 0, []
    for (i, _), e in zip(docs, model.encode_batch([t for _, t in docs], add_special_tokens=False)):
        ids = np.array([*e.ids, 2], "<u4")
        want.append((i, at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    assert [tuple(r) for r in result(spark, sf, "op3_token_files")] == want


def test_sharding(spark, sf, docs):
    rows = result(spark, sf, "op4_sharding")
    assert [(r.doc_id, r["size"], r.text_crc32) for r in rows] == [(i, len(t.encode()) + 8, brute.crc(t)) for i, t in docs]
    load, slots = {}, {}
    for r in rows:
        load[r.shard] = load.get(r.shard, 0) + r["size"]
        slots.setdefault(r.shard, []).append(r.slot)
    assert set(load) == set(range(24)) and all(sorted(s) == list(range(len(s))) for s in slots.values())
    largest = max(r["size"] for r in rows)
    assert max(load.values()) - min(load.values()) <= max(largest, 0.02 * sum(load.values()) / 24)


def test_equal_texts_share_a_shard(spark):
    sf = "/root/testdata/sf0.01"
    text = dict(duckdb.sql(f"SELECT doc_id, text FROM '{sf}/documents.parquet'").fetchall())
    at = {}
    for r in result(spark, sf, "op4_sharding"):
        at.setdefault(text[r.doc_id], set()).add(r.shard)
    assert len(at) < len(text) and all(len(shards) == 1 for shards in at.values())


def test_repeats(spark, sf, docs):
    want = brute.repeats(docs, 200)
    assert [(r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in result(spark, sf, "op6_repeats")] == want


def test_secrets(spark):
    sf = "/root/testdata/sf0.01"
    docs = duckdb.sql(f"SELECT doc_id, text FROM '{sf}/documents.parquet' ORDER BY doc_id").fetchall()
    rows = result(spark, sf, "op7_secrets")
    assert [(r.n_assign, r.n_access, r.n_hex, r.base_sha256) for r in rows] == [brute.secrets(t) for _, t in docs]
    assert sum(r.n_assign + r.n_access + r.n_hex for r in rows) > 0


def test_bpe(spark, sf, docs):
    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as file:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, file)}
    model = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = []
    for i, t in docs:
        ids = np.array(model.encode_ordinary(t), "<u4")
        want.append((i, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(t.encode()).hexdigest()))
    assert [tuple(r) for r in result(spark, sf, "op9_bpe")] == want


def test_near_duplicates(spark, sf, docs):
    assert [tuple(r) for r in result(spark, sf, "op10_near_duplicates")] == brute.near(docs, 3, 85)


def test_near_duplicates_larger(spark):
    sf = "/root/testdata/sf0.1"
    docs = duckdb.sql(f"SELECT doc_id, text FROM '{sf}/documents.parquet' ORDER BY doc_id").fetchall()
    assert [tuple(r) for r in result(spark, sf, "op10_near_duplicates")] == brute.near(docs, 3, 85)


def test_url_filter(spark, sf):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW pages AS SELECT * FROM '{sf}/pages.parquet'")
    want = con.sql(queries.ORACLES["op5_url_filter"]).fetchall()
    got = queries.QUERIES["op5_url_filter"](spark, sf).collect()
    assert sorted(map(tuple, got)) == sorted(want) if all(w[3] for w in want) else sorted(map(str, map(tuple, got))) == sorted(map(str, want))


def test_leaks(spark):
    """Documents that hold a whole benchmark item are found, and few others."""
    sf = "/root/testdata/sf0.01"
    items = duckdb.sql(f"SELECT item_id, text FROM '{sf}/benchmark.parquet'").fetchall()
    docs = dict(duckdb.sql(f"SELECT doc_id, text FROM '{sf}/documents.parquet'").fetchall())
    holds = {i for i, t in docs.items() if any(b in t for _, b in items)}
    found = {r.doc_id for r in result(spark, sf, "op8_decontaminate") if r.contaminated}
    assert holds and holds <= found and len(found) <= max(3 * len(holds), len(holds) + 10)


@pytest.mark.parametrize("name", ("op7_secrets", "op10_near_duplicates"))
def test_sql_twins(spark, sf, name):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    made = queries.QUERIES[name](spark, sf)
    want = con.sql(queries.ORACLES[name])
    columns = sorted(made.columns)
    assert columns == sorted(want.columns)
    assert sorted(map(tuple, made.select(columns).collect())) == sorted(want.select(*columns).fetchall())
