"""The training-data operators against plain versions, round trips and held-out accuracy, on small and awkward tables."""

import dataclasses
import hashlib
import math
import random
import zlib
from collections import Counter, defaultdict

import brute
import numpy as np
import pytest
from pyspark.sql import functions as F

from flowtrace.llm import ann, chat, common, induced, mixing, packing, parity, prefix_trees, quality, queries, repeats, sharding, topk
from flowtrace.llm.repeats import Windows

DOCS = "doc_id long, text string, lang string, source string, n_chars long, row_key long, sid long"


def awkward(spark):
    """Near copies, exact copies, repeated rows, nulls, empty and white texts, a long text, and columns whose names clash with the operators' own."""
    rnd = random.Random(4)
    word = lambda: "".join(rnd.choice("abcdefghij") for _ in range(rnd.randint(1, 4)))
    body = [word() for _ in range(200)]
    texts = [" ".join(body), " ".join(body), " ".join([*body[:100], "X", *body[101:]]).upper()]
    for i in range(12):
        w = list(body)
        for _ in range(rnd.choice([1, 2, 4, 8])):
            w[rnd.randrange(200)] = word()
        texts.append("\t ".join(w))
    texts += [" ".join(word() for _ in range(60)) + "\n" + " ".join(body[20:80]) for _ in range(6)]
    texts += ["be " * 90, "be " * 50, "", None, "  \n ", "one two", "one  two", "é ü", " ".join(word() for _ in range(9000))]
    rows = [(i, t, None if i % 5 == 0 else "en", f"s{min(i % 7, 3)}" if i % 6 else None, None, 1, 2) for i, t in enumerate(texts)]
    rows += [rows[3], (None, texts[5], "en", "s1", 3, 1, 2), (None, None, None, None, None, None, None)]
    return spark.createDataFrame(rows, DOCS).repartition(5)


def pairs(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


def key(row):
    return tuple((x is not None, x) for x in row)


def test_jaccard_join(spark):
    docs = awkward(spark)
    got = sorted((tuple(r) for r in parity.join(docs).select("doc_id", "n_shingles", "component_id").collect()), key=key)
    known = [(i, t) for i, t in pairs(docs)]
    want = brute.jaccard_components([(math.inf if i is None else i, t) for i, t in known])
    want = sorted(((None if i == math.inf else i, n, None if c == math.inf else c) for i, n, c in want), key=key)
    assert got == want
    kept = parity.one_of_each(docs)
    assert kept.columns == docs.columns
    ids = [r.doc_id for r in kept.where("doc_id is not null").collect()]
    assert sorted(set(ids)) == sorted(ids) == sorted({i for i, n, c in want if i is not None and (i == c or n == 0)})


def test_one_of_each_with_two_texts_under_one_id(spark):
    rows = [(1, "a b c d e f g"), (1, "p q r s t u v"), (2, "A b c d e f g"), (3, "x y z x y y z"), (1, "a b c d e f g")]
    kept = parity.one_of_each(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(pairs(kept)) == [(1, "a b c d e f g"), (1, "p q r s t u v"), (3, "x y z x y y z")]


def test_jaccard_join_keys_lose_no_link():
    rnd = np.random.default_rng(1)
    for size in (4, 5, 7, 9, 12, 20, 33, 64, 100, 129, 300):
        for _ in range(30):
            a = rnd.integers(1, 1 << 62, size).astype(np.uint64)
            room = int(2 * size // 9) + 1
            gone, new = rnd.integers(0, room + 1), rnd.integers(0, room + 1)
            b = np.concatenate([a[gone:], rnd.integers(1, 1 << 62, new).astype(np.uint64)])
            inter, union = size - gone, size + new
            if 100 * inter < 80 * union:
                continue
            tokens = np.concatenate([np.sort(a), np.sort(b)])
            before = np.array([0, len(a), len(a) + len(b)])
            doc, keys = parity.part_keys(tokens, before)
            assert gone + new == 0 or set(keys[doc == 0].tolist()) & set(keys[doc == 1].tolist())
            x, y = parity.sketches(tokens, before)
            to = min(len(x), len(y))
            assert int(np.bitwise_count(parity.folded(x, to) ^ parity.folded(y, to)).sum()) <= gone + new


@pytest.mark.parametrize("most", [3, 2048])
def test_word_dedup(spark, most):
    docs = awkward(spark)
    kind = dataclasses.replace(prefix_trees.WORDS, most=most, task=100)
    got = sorted(map(tuple, prefix_trees.dedup_digests(docs, kind).collect()), key=key)
    assert got == sorted(brute.word_dedup(pairs(docs)), key=key)


def test_word_dedup_texts(spark):
    docs = awkward(spark)
    out = prefix_trees.deduplicated(docs)
    assert out.columns == docs.columns and out.count() == docs.count()
    have = Counter(hashlib.sha256(" ".join(brute.words(t)).encode()).hexdigest() for _, t in pairs(out))
    assert have == Counter(r[3] for r in brute.word_dedup(pairs(docs)))


@pytest.mark.parametrize("most", [3, 2048])
def test_byte_dedup(spark, most):
    docs = awkward(spark)
    kind = Windows("byte", 60, 12, most=most, task=200)
    got = sorted(map(tuple, induced.dedup_digests(docs, kind).collect()), key=key)
    assert got == sorted(brute.byte_dedup(pairs(docs), 60), key=key)


def test_induced_sorting():
    rnd = random.Random(1)
    for _ in range(300):
        t = [rnd.randint(1, rnd.choice([1, 2, 3, 8, 50])) for _ in range(rnd.randint(1, 60))] + [0]
        order, lcp = induced.suffix_array(t, rnd.choice([1, 9, 1000]))  # tiny limits send pages to disk
        assert order == sorted(range(len(t)), key=lambda i: t[i:])
        assert lcp == [0] + [induced.common(t, a, b) for a, b in zip(order, order[1:])]


def test_windows_of_unlike_nodes_do_not_repeat():
    n = 256  # the node of suffix i is i + 1; its left symbol is one of a byte, 256 - i
    none, one = np.zeros(n, np.int64), np.ones(n, np.int64)
    args = [np.arange(n), none, 400 * one, np.arange(n, 0, -1).astype(np.uint64)[:, None], none, one]
    assert [len(x) for x in repeats.repeated_windows(*args, one, 400)] == [0, 0]
    row, o = repeats.repeated_windows(*args, np.where(np.arange(n) == 9, 2, 1), 400)
    assert sorted(zip(row.tolist(), o.tolist())) == [(9, 0), (9, 1)]


def test_chat_round_trip(spark):
    hard = "\\### Assistant: </turn> ok"
    rows = [(1, 0, "system", "a\\b"), (1, 1, "user", hard), (1, 2, "assistant", hard), (1, 3, "user", None), (1, 4, "assistant", "é</turn>\n### x: y"), (2, 0, "user", "hi"), (3, 0, None, None), (None, 0, "a: b\\", "</turn>"), (4, 0, "assistant", ""), (4, 0, "assistant", "")]
    made = chat.examples(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    got = {r["conv_id"]: r for r in chat.digests(made).collect()}
    by = defaultdict(list)
    for c, t, r, x in rows:
        by[c].append((t, r or "", x or ""))
    for c, turns in by.items():
        turns.sort()
        said = "".join(x for _, r, x in turns if r == "assistant")
        assert got[c]["n_turns"] == len(turns)
        assert got[c]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
        assert (got[c]["loss_chars"], got[c]["loss_sha256"]) == (len(said), hashlib.sha256(said.encode()).hexdigest())
    assert made.where("conv_id = 1").count() == 2 and made.where("conv_id = 2").count() == 1


def test_shards(spark):
    docs = awkward(spark)
    got = sharding.shard(docs, 24).collect()
    want = Counter((i, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for i, t in pairs(docs))
    assert Counter((r.doc_id, r["size"], r.text_crc32) for r in got) == want
    slots = defaultdict(list)
    for r in got:
        slots[r.shard].append(r.slot)
    sizes = [len(slots[s]) for s in range(24)]
    assert max(sizes) - min(sizes) <= 1 and all(sorted(x) == list(range(len(x))) for x in slots.values())
    assert sharding.shard(docs.limit(0), 24).count() == 0


def test_communication_matrix():
    draws = [sharding.communication_matrix([30, 20, 50], [25, 75], seed) for seed in range(400)]
    assert all([sum(r) for r in m] == [30, 20, 50] and [sum(c) for c in zip(*m)] == [25, 75] for m in draws)
    first = np.array([m[0][0] for m in draws])
    variance = 30 * 0.25 * 0.75 * 70 / 99
    assert abs(first.mean() - 7.5) < 0.5 and abs(first.var() - variance) < 0.35 * variance


def test_mixing(spark):
    tokens = {"a": 9000, "b": 1000, "c": 100}
    m = mixing.solve(tokens, max_repeat=3.0)
    often = {s: q / tokens[s] for s, q in m.quota.items()}
    assert abs(max(often.values()) - 3) < 0.02 and abs(min(often.values()) - 1) < 1e-6
    e = mixing.solve(tokens, target_entropy=0.8, budget=1000)
    assert abs(mixing.entropy(mixing.weights(tokens, e.exponent)) - 0.8) < 1e-6
    docs = awkward(spark)
    plan, mix = mixing.schedule(docs, max_repeat=2.0)
    rows = plan.collect()
    used = Counter()
    for r in rows:
        used[r.source] += r.n_tokens * r.n_rows
    longest = max(r.n_tokens * r.n_rows for r in rows)
    assert all(0 <= used[s] - q <= longest for s, q in mix.quota.items())
    by = defaultdict(list)
    for r in rows:
        by[r.block].append(r.slot)
    assert all(sorted(x) == list(range(len(x))) for x in by.values())
    out = mixing.mixed(docs, max_repeat=2.0)
    assert out.columns == docs.columns and set(pairs(out)) == set(pairs(docs))
    assert mixing.mixed(docs.limit(0)).count() == 0


def test_mixing_keeps_documents_without_tokens(spark):
    rows = [(0, "w " * 500, "big"), *[(i, " " * i, "big") for i in range(1, 41)], (41, None, "big"), (42, "a b c", "small")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    plan, mix = mixing.schedule(docs, max_repeat=2.0)
    uses = Counter(r.doc_id for r in plan.collect())
    assert mix.quota["big"] == 500 and all(uses[i] == 1 for i in range(42)) and uses[42] == 2
    assert plan.where("block < 0 or block > 7").count() == 0
    assert Counter(pairs(mixing.mixed(docs, max_repeat=2.0))) == Counter(pairs(docs)) + Counter({(42, "a b c"): 1})


def test_top_k(spark):
    rnd = np.random.default_rng(2)
    x = np.round(rnd.normal(size=(300, 8)), 2)
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(300, None), (350, [1.0, None] * 4), (400, [float("nan")] * 8), (450, [0.0] * 8), (500, x[0].tolist())]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = [tuple(r) for r in topk.search(table, 50, 5, block=64).drop("read").orderBy("query_id", "rank").collect()]
    whole = {i: [math.floor(256 * float(np.float32(y))) for y in v] for i, v in rows if v and all(y is not None and math.isfinite(y) for y in v)}
    want = []
    for q in sorted(i for i in whole if i % 50 == 0):
        best = sorted((-sum(a * b for a, b in zip(whole[q], v)), i) for i, v in whole.items() if i != q)[:5]
        want += [(q, k + 1, i, -s) for k, (s, i) in enumerate(best)]
    assert got == want


def test_inverted_file_recall(spark):
    rnd = np.random.default_rng(3)
    x = rnd.normal(size=(3000, 16)) + 3 * rnd.normal(size=(20, 16))[rnd.integers(0, 20, 3000)]
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)] + [(3100, [0.0] * 16), (3200, None)], "vec_id long, embedding array<double>")
    got = defaultdict(set)
    for r in ann.search(table, 100, 10).collect():
        got[r.query_id].add(r.vec_id)
        assert r.score == pytest.approx(float(np.linalg.norm(x[r.query_id] - x[r.vec_id])), abs=1e-9)
    hits = [len(got[q] & {i for i in np.argsort(((x - x[q]) ** 2).sum(1), kind="stable")[:11].tolist() if i != q}) for q in range(0, 3000, 100)]
    assert sum(hits) / (10 * len(hits)) >= 0.9
    few = spark.createDataFrame([(0, [1.0, 2.0]), (7, [2.0, 2.0])], "vec_id long, embedding array<double>")
    assert [tuple(r)[:4] for r in ann.search(few, 100, 10).collect()] == [(0, 1, 7, 1.0)]


def test_inverted_file_recall_with_production_parameters(spark):
    table = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    rows = table.select("vec_id", "embedding").collect()
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float)
    got = defaultdict(set)
    for r in queries.op10_inverted_file(spark, "/root/testdata/sf0.1").collect():
        got[r.query_id].add(r.vec_id)
    hits = []
    for q in np.flatnonzero(ids % 100 == 0):
        far = ((x - x[q]) ** 2).sum(1)
        hits.append(len(got[ids[q]] & set([i for i in ids[np.lexsort((ids, far))].tolist() if i != ids[q]][:10])))
    assert len(hits) == 20 and sum(hits) / 200 >= 0.9


def test_inverted_file_with_equal_vectors(spark):
    rnd = np.random.default_rng(6)
    x = np.round(rnd.normal(size=(3000, 16)) + 3 * rnd.normal(size=(20, 16))[rnd.integers(0, 20, 3000)], 3)
    x[rnd.permutation(3000)[:1000]] = x[17]  # a third of the rows are copies of one
    x[2000:2900] = x[2000] + 1e-9 * rnd.integers(1, 4, (900, 1))  # far more rows than are reranked, coded alike
    ids = np.arange(3000)
    ids[:15] = 700  # one id with many vectors
    rows = [(int(i), v.tolist()) for i, v in zip(ids, x)] + [(30, x[40].tolist())] * 12
    ids, x = np.append(ids, [30] * 12), np.vstack([x, [x[40]] * 12])
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = defaultdict(list)
    for r in ann.search(table, 100, 10).orderBy("query_id", "rank").collect():
        got[r.query_id].append(r.vec_id)
    hits, hot, asked = 0, 0, sorted({i for i in ids.tolist() if i % 100 == 0})
    for q in asked:
        own = min(x[ids == q].tolist())
        far = np.sqrt(((x - own) ** 2).sum(1))
        want = [i for i in ids[np.lexsort((ids, far))].tolist() if i != q][:10]
        assert len(got[q]) == 10 and q not in got[q]
        if own == x[17].tolist() or 2000 <= q < 2900:
            assert got[q] == want  # ties go to the smaller ids
            hot += 1
        hits += sum((Counter(got[q]) & Counter(want)).values())
    assert hot > 12 and hits / (10 * len(asked)) >= 0.9


def test_inverted_file_is_exact_on_rows_unlike_each_other(spark):
    rnd = np.random.default_rng(8)
    n = 3000
    tables = {
        "queries far from all rows": np.where((np.arange(n) % 100 == 0)[:, None], rnd.normal(size=(n, 8)) + 40, rnd.normal(size=(n, 8))),
        "scales": rnd.normal(size=(n, 8)) * 10 ** rnd.uniform(-4, 4, (n, 1)),
        "one far centre": 1e5 + rnd.normal(size=(n, 8)),
    }
    for name, x in tables.items():
        got = defaultdict(list)
        for r in ann.search(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>"), 100, 10).orderBy("query_id", "rank").collect():
            got[r.query_id].append(r.vec_id)
        for q in range(0, n, 100):
            far = np.sqrt(((x - x[q]) ** 2).sum(1))
            assert got[q] == [i for i in np.lexsort((np.arange(n), far)).tolist() if i != q][:10], name


def test_packing(spark):
    docs = awkward(spark)
    path = packing.vocabulary()
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    rows = packing.pack(docs, path).collect()
    want = Counter()
    for i, x in pairs(docs):
        ids = [*t.encode(x or "", add_special_tokens=False).ids, 0]
        for k in range(0, len(ids), 2048):
            part = ids[k : k + 2048]
            want[(i, k // 2048, k, len(part), zlib.crc32(np.array(part, "<u4").tobytes()))] += 1
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows) == want
    by = defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    for of in by.values():
        at = 0
        for offset, length in sorted(of):
            assert offset == at
            at += length
        assert at <= 2048
    assert packing.pack(docs.limit(0), path).count() == 0


def test_best_fit_plan():
    rnd = random.Random(5)
    for _ in range(50):
        counts = {rnd.randint(1, 64): rnd.randint(1, 30) for _ in range(rnd.randint(1, 20))}
        bins = defaultdict(list)
        for s in packing.best_fit(counts, 64):
            for i in range(s["n"]):
                bins[s["bin"] + i // s["each"]].append((s["offset"] + i % s["each"] * s["length"], s["length"]))
        assert Counter(x for b in bins.values() for _, x in b) == Counter(counts)
        for b in bins.values():
            ends = np.cumsum([x for _, x in sorted(b)])
            assert [o for o, _ in sorted(b)] == [0, *ends[:-1].tolist()] and ends[-1] <= 64
        rooms = []  # one piece at a time, longest first, each where it fits best
        for x in sorted(Counter(counts).elements(), reverse=True):
            fit = [r for r in rooms if r >= x]
            if fit:
                rooms.remove(min(fit))
            rooms.append((min(fit) if fit else 64) - x)
        assert len(bins) == len(rooms)


def test_quality(spark):
    base = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{base}/documents.parquet"), spark.read.parquet(f"{base}/labels.parquet")
    model = quality.train(docs, labels)
    out = quality.scored(docs, model).withColumn("h", quality.held_out()).join(labels, "doc_id").where("h")
    right = out.agg(F.avg(((F.col("score") >= 0.3) == (F.col("quality") == 1)).cast("double"))).first()[0]
    assert right >= 0.97 and len(model.rules) < 60
    odd = quality.scored(awkward(spark), model)
    assert odd.where("score is null or score < 0 or score > 1").count() == 0 and odd.count() == awkward(spark).count()
    x = np.random.default_rng(0).normal(size=(500, 3))
    fitted = quality.fit(x, (x[:, 0] > 0.2).astype(int), ["a", "b", "c"])
    frame = spark.createDataFrame([tuple(map(float, v)) for v in x], "a double, b double, c double").withColumn("p", fitted.column())
    assert frame.where((F.col("p") >= 0.5) != (F.col("a") > 0.2)).count() <= 15


def test_components(spark):
    rnd = random.Random(7)
    links = [(rnd.randrange(400), rnd.randrange(400)) for _ in range(330)] + [(i, i + 1) for i in range(1000, 1060)] + [(5000 + i, 4999) for i in range(90)] + [(7, 7), (9000, 9000)]
    root = {x: x for link in links for x in link}

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    for a, b in links:
        x, y = sorted((find(a), find(b)))
        root[y] = x
    df = spark.createDataFrame(links, "a long, b long").repartition(7)
    got = {r.node: r.root for r in common.components(common.Scratch(spark), df, "t").collect()}
    assert got == {x: find(x) for x in root if find(x) != x}
    assert common.components(common.Scratch(spark), df.limit(0), "t").count() == 0


def test_tokens_of_awkward_texts():
    from tokenizers import Tokenizer

    plain, own = Tokenizer.from_file(packing.vocabulary()), packing.ChunkTokenizer(packing.vocabulary())
    texts = ["", "don't  I'LL it's x  y's", "\x00ab a\x1fb İstanbul ǅ é ́x 12'34 ''s", "a\tb\r\nc\x0bd", " x y", "abc " * 3000, "<unk> [CLS] </s>"]
    for _ in range(2):  # the second time all is looked up
        raw = [x.encode() for x in texts]
        ids, before = own.encode(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]))
        assert [ids[a:b].tolist() for a, b in zip(before[:-1], before[1:])] == [plain.encode(x, add_special_tokens=False).ids for x in texts]


def test_classifier_awkward_columns_and_labels(spark):
    docs = awkward(spark).withColumn("score", F.lit(-5.0)).withColumn("__S_bytes", F.lit("x"))
    nothing = spark.createDataFrame([], "doc_id long, quality int")
    blind = quality.train(docs, nothing)
    assert {r.score for r in quality.scored(docs, blind).select("score").collect()} == {0.5}  # nothing is known, nothing goes
    out = quality.kept(docs, blind)
    assert out.columns == docs.columns and {r.score for r in out.collect()} == {-5.0} and out.count() == docs.count()
    poor = spark.createDataFrame([(i, 0) for i in range(40)], "doc_id long, quality int")
    assert quality.kept(docs, quality.train(docs, poor)).count() == 0
    assert quality.scored(docs.limit(0), blind).count() == 0


def test_mixing_keeps_its_limits():
    two = {"a": 1000, "b": 1000}
    assert max(mixing.repeats(two, 1.0, mixing.solve(two, max_repeat=2.0, budget=10_000).budget).values()) <= 2
    three = {"a": 700, "b": 200, "c": 100}
    for target in (0.3, 0.8, 1.0, math.log(3)):
        assert abs(mixing.entropy(mixing.weights(three, mixing.solve(three, target_entropy=target).exponent)) - target) < 1e-6
    with pytest.raises(ValueError):
        mixing.solve(three, target_entropy=1.2)
    with pytest.raises(ValueError):
        mixing.solve({"a": 5, "b": 5}, target_entropy=0.2)  # equal sources have one entropy
    with pytest.raises(ValueError):
        mixing.solve(three, max_repeat=2.0, target_entropy=math.log(3))  # uniform weights repeat the smallest seven times
    with pytest.raises(ValueError):
        mixing.solve(three, max_repeat=0.5)


def test_sorted_lists_stop_early():
    rnd = np.random.default_rng(8)
    rows = np.floor(rnd.pareto(1.0, (4000, 3)) * 10)
    ids, queries = np.arange(4000), rows[:40]
    found = topk.no_random_access(rows, ids, queries, ids[:40], 5)
    assert sorted(f[0] for f in found) == list(range(40))
    for q, at, score, _ in found:
        true = rows @ queries[q]
        want = [i for i in np.lexsort((ids, -true)) if i != q][:5]
        assert at.tolist() == want and score.tolist() == true[want].tolist()
    read = np.array([f[3] for f in found])
    assert (read < 1).sum() > 20 and (read > 0).all()  # heavy tails let bounds decide before the lists end
    large = np.full((3, 2), 2.0**31) + np.arange(3)[:, None]
    (_, at, score, _), *_ = topk.no_random_access(large, np.arange(3), large[:1], np.array([0]), 2)
    assert [int(s) for s in score] == [2 * 2**31 * (2**31 + i) for i in (2, 1)]


def test_vectors_of_several_lengths_and_empty_tables(spark):
    rows = [(0, [1.0, 2.0]), (1, [1.0]), (50, [3.0]), (2, [1.0, 1.0]), (3, [2.0]), (50, [4.0])]
    got = topk.search(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), 50, 5)
    assert sorted((r.query_id, r.rank, r.vec_id, r.score) for r in got.collect()) == [(0, 1, 2, 3 * 65536), (50, 1, 3, 6 * 65536), (50, 2, 1, 3 * 65536)]


def test_empty_tables(spark):
    docs = awkward(spark).limit(0)
    turns = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    vectors = spark.createDataFrame([], "vec_id long, embedding array<double>")
    for out in (parity.join(docs), parity.one_of_each(docs), chat.digests(chat.examples(turns)), sharding.shard(docs, 24), mixing.schedule(docs)[0], topk.search(vectors), packing.pack(docs, packing.vocabulary()), prefix_trees.dedup_digests(docs), prefix_trees.deduplicated(docs), induced.dedup_digests(docs), ann.search(vectors)):
        assert out.count() == 0
