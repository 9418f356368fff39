"""Hashes that collide, literal special tokens, clashing names, whole groups, files' layout, plans, and recall."""

import random
import zlib

import brute
import numpy as np
from approxsub import _tokenizer_assets
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from approxsub.llm import bpe, common, decontaminate, neardup, pieces, quality, repeats, secrets, sharding, tokenfile, toxicity, urlfilter

BYTES, FILE = (_tokenizer_assets.path(f"byte_bpe_50k.{kind}") for kind in ("tiktoken", "json"))


def alike(n):
    """Two words of ``n`` letters that any polynomial hash modulo a power of two takes for one from 1,024 letters on."""
    bits = [0]
    while len(bits) < n:
        bits += [1 - b for b in bits]
    return "".join("ab"[b] for b in bits), "".join("ba"[b] for b in bits)


TEXTS = [w for n in (64, 128, 1024, 2048) for w in alike(n)] + ["hello <|endoftext|> world", "x<|endof", "text|>y", None, "", " it's  \u00e9\u4e2d a"]


def plain_model():
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.load_ranks(BYTES), special_tokens={})


def test_range_hashes_tell_alike_words_apart():
    for n in (1024, 4096):
        data = np.frombuffer("".join(alike(n)).encode(), np.uint8)
        a, b = common.RangeHash(data)(np.array([0, n]), np.array([n, 2 * n]))
        assert a != b
    a, b = alike(2048)
    text = f"{a} x y {b} x y\n{a}\n{b}\n{a}\n"
    counts, _ = quality.statistics(pa.array([text]))
    assert tuple(counts[0]) == brute.quality(text)[:5]
    assert neardup.word_digests(np.frombuffer((a + b).encode(), np.uint8), np.array([0, 2048, 4096]))[0] != neardup.word_digests(np.frombuffer(b.encode(), np.uint8), np.array([0, 2048]))[0]


def test_range_hash_of_ranges_beyond_one_difference(monkeypatch):
    data = np.random.default_rng(1).integers(0, 256, 3000, dtype=np.uint8)
    start, end = np.array([0, 5, 100, 7]), np.array([3000, 2900, 100, 8])
    whole = common.RangeHash(data)(start, end)
    monkeypatch.setattr(common, "_SPAN", 64)
    assert (common.RangeHash(data)(start, end) == whole).all()


@pytest.mark.parametrize("collide", (False, True))
def test_both_encoders_equal_the_libraries(monkeypatch, collide):
    """Also where every longer piece has one and the same hash."""
    if collide:
        monkeypatch.setattr(pieces, "RangeHash", lambda data: lambda start, end: np.full(len(start), 7, np.uint64))
    words = [w * k for w in ("longish", "otherwise", "unlikelihood") for k in (1, 2, 5)]
    texts = [*TEXTS, " ".join(words), " ".join(reversed(words)), "tail"]
    coder, decoder, plain = bpe.Encoder(bpe.load_ranks(BYTES), _tokenizer_assets.PATTERN), bpe.Decoder(bpe.load_ranks(BYTES)), plain_model()
    for text, ids in zip(texts, coder.encode(pa.array(texts))):
        assert np.frombuffer(ids, "<u4").tolist() == plain.encode_ordinary(text or "") and decoder.decode(ids) == (text or "")
    library, model = tokenfile.LibraryEncoder(FILE, _tokenizer_assets.PATTERN), Tokenizer.from_file(FILE)
    for text, ids in zip(texts, library.encode(pa.array(texts))):
        assert ids.tolist() == model.encode(text or "", add_special_tokens=False).ids
    assert model.encode(TEXTS[8], add_special_tokens=False).ids == [31373, 220, 50256, 995]


def test_token_files_layout_and_selective_reads(spark):
    rng = random.Random(3)
    rows = [(k // 2 if k % 10 else 7, " ".join(rng.choice(("alpha", "beta", "gamma delta", "x")) for _ in range(rng.randrange(200)))) for k in range(400)]
    files = tokenfile.write_token_files(spark.createDataFrame(rows, "doc_id long, text string"), FILE, _tokenizer_assets.PATTERN, parts=3)
    used: dict[str, set] = {}
    for name in files.inputFiles():
        meta = pq.ParquetFile(name.removeprefix("file://").removeprefix("file:")).metadata
        for g in range(meta.num_row_groups):
            group = meta.row_group(g)
            assert group.total_byte_size <= 2 * tokenfile.ROW_GROUP_BYTES
            for c in range(group.num_columns):
                column = group.column(c)
                assert column.has_column_index and column.has_offset_index or not group.num_rows
                used.setdefault(column.path_in_schema, set()).update(column.encodings)
    assert any(e.endswith("DICTIONARY") for e in used["ids.list.element"]) and any(e.startswith("DELTA") for column in used.values() for e in column)
    model = Tokenizer.from_file(FILE)
    want = sorted((i, [*model.encode(t, add_special_tokens=False).ids, 2]) for i, t in rows)
    assert sorted((r.doc_id, list(r.ids)) for r in tokenfile.read_tokens(files).collect()) == want
    some = tokenfile.read_tokens(files, [3, 7])
    assert sorted((r.doc_id, list(r.ids)) for r in some.collect()) == [w for w in want if w[0] in (3, 7)]
    assert "PushedFilters: [In(doc_id" in some._jdf.queryExecution().toString()
    meta = tokenfile.starts(files)
    assert "ids" not in [c for c in meta.columns] and "ids:array" not in meta._jdf.queryExecution().executedPlan().toString()
    at = 0
    for d, m in zip(*(df.orderBy("start").collect() for df in (tokenfile.digests(files), meta))):
        assert (d.start, d.n_tokens) == (m.start, m.n_tokens) and d.start == at
        at += d.n_tokens
    crcs = sorted(zlib.crc32(np.array(ids, "<u4").tobytes()) for _, ids in want)
    assert sorted(r.ids_crc32 for r in tokenfile.digests(files).collect()) == crcs


def test_names_of_the_callers_columns_stay(spark):
    names = ["__row", "__n", "__key", "__cuts", "__base", "row_key", "of_row", "stays", "nth", "cuts", "body", "covers", "base_lines", "lines", "low", "held"]
    rows = [(k, text, *(f"{n}{k}" for n in names)) for k, text in enumerate(["a secret = abcdefgh here", "the same words over again " * 5, "the same words over again " * 5, None, ""])]
    df = spark.createDataFrame(rows, "doc_id long, text string, " + ", ".join(f"`{n}` string" for n in names))
    kept = neardup.keep_one(df)
    assert kept.columns == df.columns and sorted(map(str, kept.collect())) == sorted(map(str, (r for r in df.collect() if r.doc_id != 2)))
    red = secrets.redact(df, "*")
    assert red.columns == df.columns and [tuple(r)[2:] for r in red.orderBy("doc_id").collect()] == [r[2:] for r in rows]
    assert secrets.scan(df, keep=df.columns).columns[: len(df.columns)] == df.columns
    cut = repeats.remove_repeats(df, keep=df.columns)
    assert sorted(r["__row"] for r in cut.collect()) == [f"__row{k}" for k in range(5)]
    pages = df.select(F.lit("x://a.net/").alias("url"), F.col("doc_id").alias("page_id"), F.lit("own").alias("__url"), F.lit("own").alias("whole_url"), F.lit(1).alias("of_url"))
    rules = spark.createDataFrame([("net", "/", "block")], "host string, path string, verdict string")
    judged = urlfilter.judge(pages, rules, keep=pages.columns)
    assert {(r["__url"], r.whole_url, r.of_url, r.rule) for r in judged.collect()} == {("own", "own", 1, "net/")}


def test_scans_move_no_text(spark, sf):
    plan = secrets.scan(spark.read.parquet(f"{sf}/documents.parquet"))._jdf.queryExecution().executedPlan().toString()
    moved = [line for line in plan.splitlines() if "Exchange hash" in line or "Exchange range" in line]
    assert moved and "Python" not in plan and "ArrowEval" not in plan
    df = spark.createDataFrame([(1, "no"), (2, "password and Secret"), (3, "sec cre ecr ret")], "doc_id long, text string")
    terms = sorted({r[3] for r in secrets.queries(secrets.RULES)})
    held = {}
    for r in secrets.postings(df, terms).join(df.select("doc_id", common.row_key(df).alias("key")), "key").collect():
        held.setdefault(r.doc_id, set()).add(r.term)
    assert held.get(1, set()) == set() and {"pas", "sec", "ret"} <= held[2] and {"sec", "cre", "ecr", "ret"} <= held[3]


def test_added_kinds_match_plain_scans(spark):
    import re

    rng = random.Random(12)
    bits = ["ghp_" + "a1B2" * 9, "ghs_short", "xoxb-" + "1a-" * 5, "xoxz-1234567890", "AIza" + "Zz_-9" * 7, "eyJ" + "ab_-" * 3 + ".eyJ" + "cd" * 5 + "." + "x" * 10, " ", "\n", "é", "-----BEGIN PRIVATE KEY-----", "-----END PRIVATE KEY-----", "secret=abcdefg"]
    rows = [(k, "".join(rng.choice(bits) for _ in range(rng.randrange(1, 9)))) for k in range(200)]
    got = {r.doc_id: r.spans for r in secrets.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for k, text in rows:
        found = []
        for place, rule in enumerate(secrets.RULES):
            found += [(m.start(), place, f"{rule.kind}:{m.start()}:{m.end()}") for m in re.finditer(rule.pattern, text) if len(m[rule.group]) >= rule.least]
        assert got[k] == ",".join(line for _, _, line in sorted(found))


def test_groups_over_a_share_are_dealt_and_others_whole(spark):
    rows = [(k, "hot " * 50) for k in range(300)] + [(1000 + k, f"pair {k // 2} " * 20) for k in range(600)]
    out = {r.doc_id: r for r in sharding.shard(spark.createDataFrame(rows, "doc_id long, text string"), 6).collect()}
    assert all(out[1000 + k].shard == out[1001 + k].shard for k in range(0, 600, 2))
    load = np.bincount([r.shard for r in out.values()], [r["size"] for r in out.values()], 6)
    assert load.max() - load.min() < 0.05 * load.mean()
    counted = spark.createDataFrame([(k, "x", 5 if k % 2 else None) for k in range(20)], "doc_id long, text string, n int")
    assert sharding.shard(counted, 2, tokens="n").count() == 20


def test_fits_do_not_depend_on_partitions_or_copies(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    twice = docs.union(docs.withColumn("doc_id", F.col("doc_id") + 10**6)).repartition(13, "text")
    more = labels.union(labels.select((F.col("doc_id") + 10**6).alias("doc_id"), *labels.columns[1:]))
    column = pa.array([r.text for r in docs.orderBy("doc_id").limit(60).collect()])
    assert (toxicity.fit(docs, labels).score(column) == toxicity.fit(twice, more).score(column)).all()
    made = quality.statistics(column)[1]
    assert (quality.fit(docs, labels).good(made) == quality.fit(twice, more).good(made)).all()


def test_equal_sets_of_different_texts_are_linked(spark):
    rows = [(1, "a b c a b c a b c a"), (2, "b c a b c a b"), (3, "A b  c a b c a b\tc a"), (4, "a b c"), (5, "x b c")]
    got = [tuple(r)[:4] for r in neardup.near_components(spark.createDataFrame(rows, "doc_id long, text string"), size=3, percent=85).orderBy("doc_id").collect()]
    assert got == brute.near(rows, 3, 85) and got[1][2] == 1 and got[2][2] == 1


def test_pipeline_stage_against_brute_force(spark):
    """Five words and 80 percent, on copies with one to twelve words changed."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    rows = []
    for k in range(60):
        base = [word() for _ in range(150)]
        rows.append((10 * k, " ".join(base)))
        for e in range(1, 5):
            w = list(base)
            for _ in range(rng.randrange(1, 13)):
                w[rng.randrange(150)] = word()
            rows.append((10 * k + e, " ".join(w)))
    want = {i for i, _, _, keep in brute.near(rows, 5, 80) if keep}
    assert {r.doc_id for r in neardup.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()} == want and 60 < len(want) < 300


def test_recall_of_edited_items_falls_slowly(spark):
    """Items of 60 words with 5 to 30 percent of the words replaced, dropped or added, against a plain alignment."""
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randrange(3, 8)))
    items = [[word() for _ in range(60)] for _ in range(40)]
    docs, share = [], {}
    for e, rate in enumerate((0.05, 0.1, 0.2, 0.3)):
        for k, item in enumerate(items):
            edited = []
            for w in item:
                if rng.random() >= rate:
                    edited.append(w)
                elif (kind := rng.randrange(3)) < 2:
                    edited += [word()] if kind else [w, word()]
            docs.append((100 * e + k, " ".join([word() for _ in range(40)] + edited + [word() for _ in range(40)])))
    index = decontaminate.build_index(spark.createDataFrame([(k, " ".join(i)) for k, i in enumerate(items)], "item_id long, text string"))
    clean = [(1000 + k, " ".join(word() for _ in range(140))) for k in range(200)]
    found = {r.doc_id: {h.item_id for h in r.hits} for r in decontaminate.find_leaks(spark.createDataFrame(docs + clean, "doc_id long, text string"), index, ["doc_id"]).collect()}
    for e in range(4):
        share[e] = np.mean([found[100 * e + k] == {k} for k in range(40)])
    assert share[0] == share[1] == 1 and share[2] >= 0.95 and share[3] >= 0.6, share
    assert not any(found[i] for i, _ in clean)
