"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing names; parts against plain versions."""

import base64
import random

import brute
import numpy as np
from approxsub import _tokenizer_assets
import pyarrow as pa
import pytest
import tiktoken
from pyspark.sql import functions as F

import corpus_pipeline
from approxsub.llm import bpe, decontaminate, gbt, neardup, pieces, quality, repeats, secrets, sharding, tokenfile, toxicity, urlfilter
from approxsub.llm.common import components

LONG = "word one two three " * 3000
ROWS = [
    (1, "the quick brown fox jumps over the lazy dog " * 8, "en"),
    (2, "the quick brown fox jumps over the lazy dog " * 8, "en"),
    (2, "the quick brown fox jumps over the lazy dog " * 8, "en"),
    (3, "", None),
    (4, None, "de"),
    (5, LONG, "en"),
    (6, "password = hunter2222 and token:abc", "en"),
    (7, " \t\n", "fr"),
    (None, "no id but a text that stays", "en"),
]
SCHEMA = "doc_id long, text string, lang string, score double, kept string, row string, size int, key string, start int"


@pytest.fixture(scope="module")
def docs(spark):
    """Columns whose names the operators use themselves."""
    return spark.createDataFrame([(*r, 1.0, "x", "y", 3, "z", 4) for r in ROWS], SCHEMA)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (2, 0, 1), (5, None, 1), (None, 1, 1), (2, 1, 0)], "doc_id long, quality int, toxic int")


def empty(df):
    return df.where(F.lit(False))


def test_row_counts_and_empty_tables(spark, docs, labels, tmp_path):
    tox, good = toxicity.fit(docs, labels, where=~toxicity.held_out()), quality.fit(docs, labels)
    bench = spark.createDataFrame([(1, "quick brown fox jumps over the lazy dog the quick"), (2, None), (3, "")], "item_id long, text string")
    index = decontaminate.build_index(bench)
    tik, js = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.path("byte_bpe_50k.json")
    runs = [
        lambda d: toxicity.score(d, tox, ["doc_id", "lang"]),
        lambda d: quality.judge(d, good, d.columns, prefix="q_"),
        lambda d: tokenfile.digests(tokenfile.write_token_files(d, js, _tokenizer_assets.PATTERN)),
        lambda d: sharding.shard(d, 3),
        lambda d: repeats.remove_repeats(d, keep_first=False),
        lambda d: repeats.remove_repeats(d, keep_first=True),
        lambda d: secrets.scan(d),
        lambda d: secrets.redact(d, "***"),
        lambda d: decontaminate.find_leaks(d, index, d.columns, prefix="l_"),
        lambda d: bpe.round_trip(d, tik, _tokenizer_assets.PATTERN, ["doc_id", "lang"]),
        lambda d: neardup.near_components(d, size=3, percent=85),
    ]
    for run in runs:
        assert run(docs).count() == len(ROWS)
        assert run(empty(docs)).count() == 0
    assert toxicity.fit(empty(docs), empty(labels)).score(pa.array(["a", None, ""])).shape == (3,)
    assert decontaminate.build_index(empty(bench)).ids == []


def test_values_of_edge_rows(docs, labels):
    q = {(r.doc_id, r.text): r for r in quality.judge(docs, quality.fit(docs, labels), docs.columns, prefix="q_").collect()}
    assert q[4, None].q_base_failed and q[3, ""].q_n_words == 0 and q[7, " \t\n"].q_n_words == 0 and q[5, LONG].q_n_words == 12000
    near = {r.doc_id: r for r in neardup.near_components(docs, size=3, percent=85).collect()}
    assert near[2].component_id == 1 and not near[2].kept and near[4].n_shingles == 0 and near[4].kept and near[None].kept
    kept = neardup.keep_one(docs).collect()
    assert sorted(str(r.doc_id) for r in kept) == ["1", "3", "4", "5", "6", "7", "None"]
    red = {r.doc_id: r.text for r in secrets.redact(docs, "***").collect()}
    assert red[6] == "*** and token:abc" and red[4] is None and red[5] == LONG
    leaks = decontaminate.find_leaks(docs, decontaminate.build_index(docs.sparkSession.createDataFrame([(9, "quick brown fox jumps over the lazy dog the quick")], "item_id long, text string")), ["doc_id"])
    assert {r.doc_id for r in leaks.collect() if r.contaminated} == {1, 2}


def test_repeats_both_modes(spark):
    rng = random.Random(4)
    base = "".join(rng.choice("abcdef ") for _ in range(600))
    rows = [(k, base[rng.randrange(100) : 300 + rng.randrange(300)] + "".join(rng.choice("xyz ") for _ in range(rng.randrange(120)))) for k in range(12)]
    rows += [(20, "a" * 900), (21, "ab" * 300), (22, "é" * 250), (23, base), (24, "a" * 199), (25, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for first in (False, True):
        got = [(r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove_repeats(df, keep_first=first).orderBy("doc_id").collect()]
        assert got == brute.repeats(rows, 200, first)


def test_a_key_of_many_long_contents(spark):
    """One passage in over 2,500 different contexts: its keys are dealt to several blocks, and strings meet twice."""
    rng = random.Random(7)
    noise = lambda n: "".join(rng.choice("uvwxyz ") for _ in range(n))
    passage, shared = noise(260), noise(150)
    rows = [(k, noise(120) + passage + (shared if k % 5 == 0 else noise(150))) for k in range(2600)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(8)
    for first in (False, True):
        got = [(r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove_repeats(df, keep_first=first).orderBy("doc_id").collect()]
        assert got == brute.repeats(rows, 200, first)


def test_contents_of_several_blocks(spark, monkeypatch):
    monkeypatch.setattr(repeats, "BLOCK_BYTES", 2000)
    rng = random.Random(7)
    base = "".join(rng.choice("abcdef ") for _ in range(500))
    rows = [(k if k else None, "".join(rng.choice("xyz ") for _ in range(90)) + base[k : 380 + 7 * k] + "".join(rng.choice("xyz ") for _ in range(90))) for k in range(24)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for first in (False, True):
        got = sorted(((r.doc_id or 0, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove_repeats(df, keep_first=first).collect()))
        assert got == [(i or 0, *rest) for i, *rest in brute.repeats(rows, 200, first)]


def test_groups_that_go_on_in_the_next_run(monkeypatch):
    monkeypatch.setattr(repeats, "BLOCK_BYTES", 5 * repeats.LENGTH)
    rng = random.Random(1)
    bodies = [rng.randbytes(repeats.LENGTH) for _ in range(40)]
    rows = [(w, (w, k), bodies[w] if k % 3 else bodies[w + 20]) for w in range(20) for k in range(rng.randrange(1, 14))]
    found = {name: (e, a) for run in repeats.compared_runs(rows) for name, e, a in run}
    for w, name, body in rows:
        same = [o for _, o, b in rows if b == body]
        assert found[name] == (name != same[0], len(same) > 1)


def test_runs_hold_whole_keys():
    rows = [((g, 0), (h, False), False, None, bytes(711)) for g, many in ((1, 730), (2, 2490), (3, 1)) for h in range(many)]
    made = list(repeats.blocks(rows))
    assert [len(run) for run in made] == [730, 2490, 1] and sum(len(r[-1]) for r in made[1]) < repeats.MOST_BYTES


def test_longest_previous_factors():
    rng = random.Random(5)
    for _ in range(40):
        data = np.array([rng.choice(b"ab") for _ in range(rng.randrange(20, 100))], np.uint8)
        length = rng.choice([12, 15, 17, 20])
        starts = np.arange(len(data) - length + 1)
        want = [[0, 0] for _ in starts]
        for i in starts:
            for j in starts:
                if i != j:
                    n = 0
                    while n < length and data[i + n] == data[j + n]:
                        n += 1
                    want[i][int(j > i)] = max(want[i][int(j > i)], n)
        back, ahead = repeats.longest_previous(data, starts, length)
        assert np.stack([back, ahead], 1).tolist() == want
        a, b = repeats.longest_previous(data, starts, length, only_full=True)
        assert ((a >= length) == (back >= length)).all() and ((b >= length) == (ahead >= length)).all()


def test_blocks_of_a_large_group(spark, monkeypatch):
    monkeypatch.setattr(neardup, "BLOCK", 4)
    rng = random.Random(3)
    words = [f"w{k}" for k in range(60)]
    rows = []
    for k in range(30):
        w = list(words)
        for _ in range(rng.randrange(0, 5)):
            w[rng.randrange(60)] = f"x{rng.randrange(1000)}"
        rows.append((k, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert [tuple(r)[:4] for r in neardup.near_components(df, size=3, percent=85).orderBy("doc_id").collect()] == brute.near(rows, 3, 85)


def test_sketches_merge_and_estimate():
    rng = np.random.default_rng(2)
    for j in (0.3, 0.6, 0.85):
        got = []
        for _ in range(30):
            n, c = 400, int(800 * j / (1 + j))
            u = rng.integers(0, 2**63, 2 * n - c, dtype=np.uint64)
            a, b = (neardup.registers(np.sort(x), np.array([0, len(x)])) for x in (u[:n], u[n - c :]))
            assert (np.maximum(a, b) == neardup.registers(u, np.array([0, len(u)]))).all()
            got.append(neardup.estimate(a, b, n, n)[0])
        assert abs(np.mean(got) - j) < 0.03


def test_components(spark):
    edges = [(5, 4), (4, 3), (9, 8), (8, 9), (3, 1), (7, 7), (20, 30), (30, 40), (40, 20)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {1: 1, 3: 1, 4: 1, 5: 1, 8: 8, 9: 8, 20: 20, 30: 20, 40: 20}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_transducer_and_stream_decoder():
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    ranks = bpe.load_ranks(path)
    coder, decoder = bpe.Encoder(ranks, _tokenizer_assets.PATTERN), bpe.Decoder(ranks)
    plain = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng = random.Random(1)
    texts = ["", "a" * 5000, "ab" * 999, "<|endoftext|> it's\u00a0x\u2028y", "  two  spaces \n\n end ", "日本語\U0001f600é ²³ ½x \x1f z\x85q"]
    texts += ["".join(rng.choice("aeiouthnsr .,'\n é😀") for _ in range(rng.randrange(200))) for _ in range(200)]
    for t, ids in zip(texts, coder.encode(pa.array(texts))):
        assert np.frombuffer(ids, "<u4").tolist() == plain.encode_ordinary(t)
        assert decoder.decode(ids) == t
    data = "é😀日x".encode() * 3
    for size in (1, 2, 3, 5):
        stream = bpe.Utf8Stream()
        assert "".join(stream.push(data[k : k + size]) for k in range(0, len(data), size)) + stream.end() == data.decode()
    stream = bpe.Utf8Stream()
    assert stream.push(b"a\xe2\x82") + stream.end() == "a\ufffd"
    assert base64.b64decode(b"IQ==") in ranks and pieces.STANDARD == _tokenizer_assets.PATTERN


def test_piece_table_that_keeps_filling_up(monkeypatch):
    monkeypatch.setattr(pieces, "MAX_PIECES", 16)
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    coder = bpe.Encoder(bpe.load_ranks(path), _tokenizer_assets.PATTERN)
    plain = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.load_ranks(path), special_tokens={})
    rng = random.Random(2)
    texts = [" ".join("".join(rng.choice("abcdé1.\n") for _ in range(rng.randrange(1, 6))) for _ in range(rng.randrange(60))) for _ in range(80)] + [None, ""]
    for t, ids in zip(texts, coder.encode(pa.array(texts))):
        assert np.frombuffer(ids, "<u4").tolist() == plain.encode_ordinary(t or "")


def test_cuts_follow_the_pattern():
    import regex

    find, rng = regex.compile(_tokenizer_assets.PATTERN).findall, random.Random(8)
    texts = ["".join(rng.choice("ab é1.\n\t '×½ɐ日\x1c") for _ in range(rng.randrange(12))) for _ in range(3000)]
    table = pieces.PieceTable(_tokenizer_assets.PATTERN, lambda found: [[k] for k in range(len(found))])
    data = np.frombuffer("".join(texts).encode(), np.uint8)
    offs = np.concatenate(([0], np.cumsum([len(t.encode()) for t in texts])))
    ends = np.append(table._cuts(data, offs), len(data))
    got = [data[a:b].tobytes().decode() for a, b in zip(ends[:-1], ends[1:])]
    assert got == [p for t in texts for p in find(t)]


def test_trees_are_monotone_and_isotonic_maps_rise():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(800, 3))
    y = ((x[:, 0] + 0.3 * rng.normal(size=800) + 0.5 * np.sin(3 * x[:, 1])) > 0).astype(float)
    forest = gbt.fit_forest(x, y, monotone={0: 1})
    grid = np.tile(rng.normal(size=(50, 1, 3)), (1, 40, 1))
    grid[:, :, 0] = np.linspace(-3, 3, 40)
    p = forest.raw(grid.reshape(-1, 3)).reshape(50, 40)
    assert (np.diff(p, axis=1) >= -1e-12).all() and ((forest.proba(x) > 0.5) == y).mean() > 0.9
    iso = gbt.fit_isotonic(forest.proba(x), y)
    assert (np.diff(iso(np.linspace(0, 1, 50))) >= 0).all()
    assert gbt.fit_forest(x[:0], y[:0]).proba(x[:2]).tolist() == [0.5, 0.5]


def test_packing():
    rng = np.random.default_rng(1)
    size = rng.integers(1, 1000, 400).astype(float)
    load = np.stack([size, size / 5, np.ones(400)], 1)
    at = sharding.pack(load, 7)
    filled = np.bincount(at, load[:, 0], 7)
    assert filled.max() - filled.min() <= 0.01 * filled.mean()
    assert sharding.pack(load[:0], 7).tolist() == []


def test_url_edges(spark):
    rows = [(1, None), (2, ""), (3, "no scheme"), (4, "HTTP://A.Example.NET/en/x?y#z"), (5, "x://net/"), (6, "x://net"), (7, "x://anet/"), (8, "x://b.org/fr/q"), (9, "x://b.org/fr"), (9, "x://b.org/fr")]
    rules = spark.createDataFrame([("net", "/", "block"), ("example.net", "/en/", "allow"), ("org", "/fr/", "block"), ("org", "/f", "allow")], "host string, path string, verdict string")
    got = sorted(tuple(r) for r in urlfilter.judge(spark.createDataFrame(rows, "page_id long, url string"), rules).select("page_id", "host", "path", F.coalesce("rule", F.lit("-")), "verdict").collect())
    assert got == sorted([
        (1, "", "", "-", "allow"), (2, "", "", "-", "allow"), (3, "", "", "-", "allow"), (4, "a.example.net", "/en/x", "example.net/en/", "allow"), (5, "net", "/", "net/", "block"),
        (6, "net", "", "-", "allow"), (7, "anet", "/", "-", "allow"), (8, "b.org", "/fr/q", "org/fr/", "block"), (9, "b.org", "/fr", "org/f", "allow"), (9, "b.org", "/fr", "org/f", "allow"),
    ])


def test_trigram_queries():
    need = secrets.required(secrets.BASE[0].pattern)
    assert need == [{"password", "passwd", "secret", "token", "apikey", "api_key"}]
    assert secrets.required(secrets.BASE[2].pattern) == [] and secrets.required(secrets.BASE[1].pattern) == [{"akia"}]


def test_secret_spans_match_plain_scans(spark):
    rng = random.Random(9)
    bits = ["password", "TOKEN", "api_key", "apikey", '"', ": ", "=", " ", "AKIA", "ABCDEFGH12345678", "0123456789abcdef", "deadbeef", "hunter", "éé", "\n", "secret=token:abcdefgh"]
    rows = [(k, "".join(rng.choice(bits) for _ in range(rng.randrange(1, 25)))) for k in range(300)]
    got = {r.doc_id: r for r in secrets.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    import hashlib

    for k, t in rows:
        r = got[k]
        assert (r.n_assign, r.n_access, r.n_hex, hashlib.sha256(r.base_spans.encode()).hexdigest()) == brute.secrets(t)


def test_alignment_is_smith_waterman():
    rng = random.Random(3)
    d = decontaminate
    for _ in range(100):
        p = np.array([rng.randrange(4) for _ in range(rng.randrange(1, 15))])
        t = np.array([rng.randrange(4) for _ in range(rng.randrange(1, 12))])
        h = np.zeros((len(t) + 1, len(p) + 1), int)
        for i in range(1, len(t) + 1):
            for j in range(1, len(p) + 1):
                h[i, j] = max(0, h[i - 1, j - 1] + (d.MATCH if t[i - 1] == p[j - 1] else d.MISMATCH), h[i - 1, j] + d.GAP, h[i, j - 1] + d.GAP)
        assert d.align(p, t)[0] == h.max()


def test_edited_leaks_are_found(spark):
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randrange(3, 8)))
    items = [[word() for _ in range(40)] for _ in range(5)]
    clean = [(k, " ".join(word() for _ in range(200))) for k in range(50)]
    dirty = []
    for k, item in enumerate(items):
        edited = [w if rng.random() > 0.12 else word() for w in item]
        dirty.append((100 + k, " ".join([word() for _ in range(60)] + edited + [word() for _ in range(60)])))
    index = decontaminate.build_index(spark.createDataFrame([(k, " ".join(i)) for k, i in enumerate(items)], "item_id long, text string"))
    got = {r.doc_id for r in decontaminate.find_leaks(spark.createDataFrame(clean + dirty, "doc_id long, text string"), index, ["doc_id"]).collect() if r.contaminated}
    assert got == {k for k, _ in dirty}


def test_pipeline_stages_keep_columns_and_clean_rows(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    at = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, at, sf)
        assert after.columns == docs.columns
        rows = after.collect()
        assert len(rows) > 0.5 * at.count(), name
        at = spark.createDataFrame(rows, docs.schema)
    last = corpus_pipeline.STAGES[-1][1](spark, at, sf)
    assert last.count() == at.count()


def test_private_keys_go_whole(spark):
    body = "\n".join(["MIIEvQIBADANBgkqhkiG9w0BAQEFAASC" * 2] * 40)
    armoured = lambda kind, tail="": f"-----BEGIN {kind}-----\n{body}\n-----END {kind}-----{tail}"
    texts = ["a " + armoured("RSA PRIVATE KEY") + " b " + armoured("PRIVATE KEY", " c"), armoured("PGP PRIVATE KEY BLOCK", "\nd"), f"e -----BEGIN PRIVATE KEY-----\n{body}", armoured("PUBLIC KEY")]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert [r.text for r in secrets.redact(df, "*").orderBy("doc_id").collect()] == ["a * b * c", "*\nd", "e *", texts[3]]


def test_long_quotes_of_longer_items(spark):
    words = [f"w{k}" for k in range(1059)]
    bench = spark.createDataFrame([(1, " ".join(words[:59])), (2, " ".join(words[59:]))], "item_id long, text string")
    docs = [" ".join(words[10:35]), " ".join(words[200:500]), " ".join(words[10:22]) + " other words", " ".join(words[70:82])]
    found = decontaminate.find_leaks(spark.createDataFrame(list(enumerate(docs)), "doc_id long, text string"), decontaminate.build_index(bench), ["doc_id"])
    assert [[h.item_id for h in r.hits] for r in found.orderBy("doc_id").collect()] == [[1], [2], [], []]
