"""The registered training-data queries and the pipeline's run(), with production parameters, against plain versions on small tables."""

import hashlib
import zlib
from collections import Counter, defaultdict

import brute
import corpus_pipeline
import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from flowtrace.llm import packing, queries

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    """Folder with the documents of the smallest tables and awkward ones, and the other tables as they are."""
    top = tmp_path_factory.mktemp("small")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    long = " ".join(f"w{i * i % 997}" for i in range(700))
    odd = [(1000, long, "en", "web", None), (1001, "so it began " + long, "en", "web", None), (1002, long, "en", "web", None), (1003, "", "en", "web", None), (1004, None, "en", None, None), (1005, " \n", "en", "web", None)]
    odd.append(odd[0])
    docs.select("doc_id", "text", "lang", "source", F.col("n_chars").cast("long")).unionByName(spark.createDataFrame(odd, DOCS)).write.parquet(f"{top}/documents.parquet")
    for t in ("labels", "conversations", "embeddings"):
        spark.read.parquet(f"{SF}/{t}.parquet").write.parquet(f"{top}/{t}.parquet")
    return str(top)


def table(spark, small, name="documents"):
    return spark.read.parquet(f"{small}/{name}.parquet")


def documents(spark, small):
    return [(r.doc_id, r.text) for r in table(spark, small).select("doc_id", "text").collect()]


def tokens(text, t):
    ids = [*t.encode(text or "", add_special_tokens=False).ids, 0]
    return [(k // 2048, k, len(ids[k : k + 2048]), zlib.crc32(np.array(ids[k : k + 2048], "<u4").tobytes())) for k in range(0, len(ids), 2048)]


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(packing.vocabulary())


def rows(df, *columns):
    return sorted(map(tuple, df.select(*columns).collect()))


def test_op1(spark, small):
    assert rows(queries.op1_parity_sketch_join(spark, small), "doc_id", "n_shingles", "component_id") == brute.jaccard_components(documents(spark, small))


def test_op2(spark, small):
    probe = "\\### Assistant: </turn> ok"
    by = defaultdict(list)
    for r in table(spark, small, "conversations").collect():
        by[r.conv_id].append((r.turn, r.role or "", r.text or ""))
    by[-7] = [(0, "user", probe), (1, "assistant", probe)]
    got = {r.conv_id: r for r in queries.op2_chat_formatting(spark, small).collect()}
    assert set(got) == set(by)
    for c, turns in by.items():
        turns.sort()
        said = "".join(x for _, r, x in turns if r == "assistant")
        assert got[c].n_turns == len(turns) and got[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(said), hashlib.sha256(said.encode()).hexdigest())


def test_op3(spark, small):
    got = queries.op3_hypergeometric_shards(spark, small).collect()
    assert Counter((r.doc_id, r.text_crc32) for r in got) == Counter((i, zlib.crc32((t or "").encode())) for i, t in documents(spark, small))
    sizes = Counter(r.shard for r in got)
    assert max(sizes.values()) - min(sizes[s] for s in range(24)) <= 1


def test_op4(spark, small):
    got = queries.op4_temperature_mixing(spark, small).collect()
    assert Counter(dict.fromkeys({(r.doc_id, r.n_tokens, r.n_rows) for r in got}, 1)) == Counter({(i, len(brute.words(t)), n): 1 for (i, t), n in Counter(documents(spark, small)).items()})
    assert max(Counter(r.doc_id for r in got).values()) <= 2


@pytest.mark.parametrize("name", queries.oracle_sql())
@pytest.mark.parametrize("sf", [SF, "/root/testdata/sf0.01"])
def test_same_rows_as_sql(spark, sf, name):
    duck = duckdb.connect()
    for t in ("documents", "conversations", "embeddings"):
        duck.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    cur = duck.execute(queries.oracle_sql()[name])
    columns = [c[0] for c in cur.description]
    df = queries.queries()[name](spark, sf)
    assert sorted(columns) == sorted(df.columns)
    want = sorted(cur.fetchall())
    assert want and rows(df, *columns) == want


def test_op6(spark, small, tokenizer):
    got = Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in queries.op6_best_fit_packing(spark, small).collect())
    assert got == Counter((i, *p) for i, t in documents(spark, small) for p in tokens(t, tokenizer))


def test_op7(spark, small):
    assert sorted(map(tuple, queries.op7_prefix_suffix_trees(spark, small).collect())) == sorted(brute.word_dedup(documents(spark, small)))


def test_op8(spark, small):
    got = queries.op8_rule_classifier(spark, small).collect()
    assert Counter(r.doc_id for r in got) == Counter(i for i, _ in documents(spark, small))
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == (r.score >= 0.3) for r in got)
    quality = {r.doc_id: r.quality for r in table(spark, small, "labels").collect()}
    right = [r.predicted == quality[r.doc_id] for r in got if r.doc_id in quality]
    assert sum(right) >= 0.9 * len(right)


def test_op9(spark, small):
    assert sorted(map(tuple, queries.op9_induced_suffix_array(spark, small).collect())) == sorted(brute.byte_dedup(documents(spark, small)))


def test_pipeline_run(spark, small, tokenizer):
    good = {r.doc_id for r in queries.op8_rule_classifier(spark, small).where("predicted = 1").select("doc_id").collect()}
    docs = sorted({(i, t) for i, t in documents(spark, small) if i in good}, key=lambda x: x[0])
    kept = [(i, t) for (i, t), (_, n, c) in zip(docs, brute.jaccard_components(docs)) if n == 0 or i == c]
    clean = {}
    for (i, t), gone in zip(kept, brute.window_removal([brute.words(t) for _, t in kept], 35)):
        clean[i] = " ".join(w for w, g in zip(brute.words(t), gone) if not g) if any(gone) else t
    source = {r.doc_id: r.source for r in table(spark, small).collect()}
    total = Counter()
    for i, t in clean.items():
        total[source[i]] += len(brute.words(t))
    got = Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in corpus_pipeline.run(spark, small).collect())
    want = {(i, *p): source[i] for i, t in clean.items() for p in tokens(t, tokenizer)}
    assert set(got) == set(want) and len(clean) > 50  # no stage loses a document or a token of one, or makes up any
    largest = max(total, key=lambda s: total[s])
    assert all(n == 1 if s == largest else 1 <= n <= 2 for n, s in ((got[p], s) for p, s in want.items()))
