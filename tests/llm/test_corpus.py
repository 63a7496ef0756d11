"""The corpus operators on hand-made tables: brute force, ties, nulls, empty tables and clashing names."""

from __future__ import annotations

import hashlib
import os
import random
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from arbordex.llm import balltree, common, leaks, lines, links, pieces, quality, queries, repeats, sharding, simhash, urls

DOC = "doc_id long, text string, lang string, source string, n_chars long"
rng = random.Random(11)
VOCAB = ["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta", "theta", "iota", "kappa", "lam", "mu", "nu", "xi"]


def prose(n, seed=None):
    r = random.Random(seed) if seed is not None else rng
    return " ".join(r.choice(VOCAB) + str(r.randrange(40)) for _ in range(n))


@pytest.fixture(scope="module")
def texts():
    long = prose(400, 1)
    shared = "This line is long enough to count as one, and many have it."
    rows = [None, "", "a", "a", "   ", "\n\n", "é" * 50, long, long, long.upper(), long + " tail", prose(5), prose(3), "x" * 5000, "ab" * 700]
    rows += [prose(30) + "\n" + shared + " " * k + "\n" + prose(8) for k in range(8)]
    rows += [prose(60, 100 + k // 3) + (f" w{k}" if k % 3 else "") for k in range(30)]
    return rows


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(None if i == 9 else i, t, "en", None if i % 7 == 0 else f"src{i % 3}", len(t or "")) for i, t in enumerate(texts)]
    rows.append(rows[10])
    return spark.createDataFrame(rows, DOC).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOC)


# 1 -------------------------------------------------------------------------------------------------------------------------


def brute_repeats(data, length):
    seen = Counter(t[p : p + length] for t in data for p in range(len(t) - length + 1))
    out = []
    for t in data:
        gone = np.zeros(len(t) + 1, dtype=bool)
        for p in range(len(t) - length + 1):
            if seen[t[p : p + length]] > 1:
                gone[p : p + length] = True
        spans = int((np.diff(np.r_[0, gone[:-1].astype(int)]) == 1).sum())
        kept = np.frombuffer(t, dtype=np.uint8)[~gone[:-1]].tobytes() if t else b""
        out.append((len(t), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("bucket,block,hot", [(4096, 1 << 18, 10_000), (2, 700, 3)])
def test_repeats(docs, monkeypatch, bucket, block, hot):
    monkeypatch.setattr(repeats, "BUCKET", bucket)
    monkeypatch.setattr(repeats, "BLOCK", block)
    monkeypatch.setattr(repeats, "SORTED", block)
    monkeypatch.setattr(common, "HOT_ROWS", hot)
    for length in (40, 400):
        rows = docs.collect()
        want = brute_repeats([(r.text or "").encode() for r in rows], length)
        got = repeats._applied(docs, "doc_id", "text", length, True, 20).collect()
        key = lambda x: (x[0] is None, x[0] or 0, *x[1:])
        assert sorted((tuple(r)[:5] for r in got), key=key) == sorted(((r.doc_id, *w) for r, w in zip(rows, want, strict=True)), key=key)
        spans = brute_passages([(r.text or "").encode().split() for r in rows], 20)
        assert sorted((str(r.doc_id), r.n_passages) for r in got) == sorted((str(r.doc_id), n) for r, n in zip(rows, spans, strict=True))


def brute_passages(data, length):
    seen = Counter(tuple(t[p : p + length]) for t in data for p in range(len(t) - length + 1))
    out = []
    for t in data:
        gone = np.zeros(len(t) + 1, dtype=bool)
        for p in range(len(t) - length + 1):
            if seen[tuple(t[p : p + length])] > 1:
                gone[p : p + length] = True
        out.append(int((np.diff(np.r_[0, gone[:-1].astype(int)]) == 1).sum()))
    return out


def thue_morse(n, a=b"a", b=b"b"):
    return b"".join(a if i.bit_count() % 2 else b for i in range(n))


def test_refinement_tells_structured_texts_apart(spark):
    """Words and their complements, on which digests by powers agree modulo 2**64, and periodic texts."""
    x, y = thue_morse(2048).decode(), thue_morse(2048, b"b", b"a").decode()
    rows = [(0, "left" + x), (1, y + "right"), (2, "ab" * 900), (3, "c" + "ab" * 300), (4, "q" * 700), (5, x[300:900])]
    got = repeats._applied(spark.createDataFrame(rows, "doc_id long, text string"), "doc_id", "text", 400, True).orderBy("doc_id").collect()
    assert [tuple(r)[1:5] for r in got] == brute_repeats([t.encode() for _, t in rows], 400)


@pytest.mark.parametrize("length", [5, 8, 13, 40, 100])
def test_refine_against_counting(length):
    r = np.random.default_rng(length)
    pieces = [r.integers(97, 99, length + int(n)).astype(np.uint8) for n in r.integers(0, 30, 60)] + [np.full(length + 9, 97, dtype=np.uint8)]
    pieces += [np.concatenate([p[:3], p]) for p in pieces[:20]]
    bucket = r.integers(0, 3, len(pieces))
    seen = Counter((b, p[i : i + length].tobytes()) for b, p in zip(bucket, pieces, strict=True) for i in range(len(p) - length + 1))
    want = [seen[b, p[i : i + length].tobytes()] > 1 for b, p in zip(bucket, pieces, strict=True) for i in range(len(p) - length + 1)]
    assert repeats.refine(pieces, bucket, length).tolist() == want
    wide = [p.astype(np.uint64) * np.uint64(1 << 40) for p in pieces]
    assert repeats.refine(wide, bucket, length).tolist() == want


def test_repeats_real_outputs(docs, empty):
    got = repeats.without_repeats(docs, length=400).collect()
    assert all(r.n_bytes - r.n_removed == len(r.kept) and sum(s.end - s.start for s in r.spans) == r.n_removed for r in got)
    assert repeats.without_repeats(empty).count() == 0


def test_op1_counts_passages_that_are_short_in_bytes(spark, tmp_path):
    passage = " ".join(f"w{i}" for i in range(51))
    assert len(passage) < 400
    texts = [f"a b {passage} c", f"d {passage.replace(' ', chr(10), 3)}", f"e {passage[:-4]} f", "g h " * 10, None]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = repeats.op1_repeated_strings(spark, str(tmp_path)).orderBy("doc_id").collect()
    assert [r.n_passages for r in got] == [1, 1, 0, 0, 0]
    assert [tuple(r)[1:5] for r in got] == brute_repeats([(t or "").encode() for t in texts], 400)


def test_map_of_shared_grams_loses_none(spark, monkeypatch):
    grams = np.random.default_rng(1).integers(-(2**63), 2**63 - 1, 3000)
    table = spark.createDataFrame([(int(g),) for g in grams], "gram long")
    bits = repeats.shared_map(table)
    assert repeats.in_map(bits, grams.view(np.uint64)).all()
    assert repeats.in_map(bits, np.random.default_rng(2).integers(0, 2**63, 10_000, dtype=np.uint64)).mean() < 0.1
    monkeypatch.setattr(repeats, "PART_BITS", 64)
    monkeypatch.setattr(repeats, "MAP_BITS", 1024)
    few = repeats.shared_map(table)
    assert len(few) == 128 and repeats.in_map(few, grams.view(np.uint64)).all()


@pytest.mark.parametrize("map_bits", [64, 4096])
def test_repeats_with_a_full_map(docs, monkeypatch, map_bits):
    want = repeats._applied(docs, "doc_id", "text", 40, True, 20).collect()
    monkeypatch.setattr(repeats, "PART_BITS", 64)
    monkeypatch.setattr(repeats, "MAP_BITS", map_bits)
    got = repeats._applied(docs, "doc_id", "text", 40, True, 20).collect()
    assert sorted(map(str, got)) == sorted(map(str, want))


# 2 -------------------------------------------------------------------------------------------------------------------------


def test_shards(docs, empty):
    got = sharding.shards(docs).collect()
    assert len(got) == docs.count()
    slots = defaultdict(list)
    for r in got:
        slots[r.shard].append(r.slot)
        assert r.grown_shard in (r.shard, 24) and 0 <= r.shard < 24
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    by_text = {r.doc_id: r.text for r in docs.collect()}
    for r in got:
        data = (by_text[r.doc_id] or "").encode()
        assert r.size == len(data) + 8 and r.text_crc32 == zlib.crc32(data)
    assert sharding.shards(empty).count() == 0


def test_shards_move_into_the_new_one_only(spark):
    ids = spark.range(20000).withColumnRenamed("id", "doc_id")
    tree = sharding.ShardTree((((2.0, 1.0), (1.0,)), ((1.0, 1.0),)))
    before = {r.doc_id: r.shard for r in sharding.assign(ids, "doc_id", tree).collect()}
    share = Counter(before.values())
    assert abs(share[0] / 20000 - 2 / 6) < 0.02 and all(abs(share[s] / 20000 - 1 / 6) < 0.02 for s in range(1, 5))
    grown = {r.doc_id: r.shard for r in sharding.assign(ids, "doc_id", tree.grown(2.0)).collect()}
    moved = [d for d in before if before[d] != grown[d]]
    assert all(grown[d] == 5 for d in moved) and abs(len(moved) / 20000 - 2 / 8) < 0.02
    changed = sharding.ShardTree((((2.0, 1.0), (3.0,)), ((1.0, 1.0),)))
    now = {r.doc_id: r.shard for r in sharding.assign(ids, "doc_id", changed).collect()}
    assert all(not (before[d] in (3, 4) and now[d] in (3, 4) and before[d] != now[d]) for d in before)


# 3 -------------------------------------------------------------------------------------------------------------------------


def test_fingerprints_and_components(docs, empty):
    got = simhash.near_duplicates(docs).collect()
    assert len(got) == docs.count()

    def fp(text):
        words = (text or "").encode().lower().split()
        if not words:
            return 0
        hs = [xxhash.xxh64_intdigest(b" ".join(words[i : i + 4]), 42) for i in range(max(1, len(words) - 3))]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))

    rows = docs.collect()
    prints = [fp(r.text) for r in rows]
    group = list(range(len(rows)))
    for _ in rows:
        for i in range(len(rows)):
            for j in range(len(rows)):
                if (prints[i] ^ prints[j]).bit_count() <= 4:
                    group[i] = group[j] = min(group[i], group[j])
    least = {}
    for r, g in zip(rows, group, strict=True):
        if r.doc_id is not None:
            least[g] = min(least.get(g, r.doc_id), r.doc_id)
    want = sorted((str(r.doc_id), f"{p:016x}", least.get(g)) for r, p, g in zip(rows, prints, group, strict=True))
    assert sorted((str(r.doc_id), r.fingerprint, r.component_id) for r in got) == want
    assert simhash.near_duplicates(empty).count() == 0


@pytest.mark.parametrize("limit", [4096, 3])
def test_bucket_links_connect_what_is_near(spark, limit):
    r = np.random.default_rng(5)
    base = r.integers(0, 1 << 62, 6)
    prints = sorted({int(b) ^ (1 << int(x)) ^ (1 << int(y)) for b in base for x, y in r.integers(0, 20, (25, 2))} | {int(x) for x in r.integers(0, 1 << 62, 40)})
    rows = spark.createDataFrame([(0, 0, True, p) for p in prints], "b1 long, b2 long, member boolean, node long")
    edges = links.bucket_links(rows, lambda x, y: np.bitwise_count(x ^ y) <= 4, 0, limit)
    got = {x.node: x.root for x in links.components(edges).collect()}
    group = {p: p for p in prints}
    for _ in range(8):
        for a in prints:
            for b in prints:
                if (a ^ b).bit_count() <= 4:
                    group[a] = group[b] = min(group[a], group[b])
    assert {p: got.get(p, p) for p in prints} == group


@pytest.mark.parametrize("few", [10**6, 0])
def test_components_of_chains_hubs_and_stars(spark, monkeypatch, few):
    monkeypatch.setattr(links, "FEW_LINKS", few)
    monkeypatch.setattr(links, "LINKS_A_PART", 20)
    r = random.Random(4)
    chain = [100 + 7 * i % 41 for i in range(41)]
    pairs = list(zip(chain, chain[1:], strict=False)) + [(500, x) for x in range(300, 360)] + [(9, 9)] * 2 + [(r.randrange(-30, 30), r.randrange(-30, 30)) for _ in range(25)]
    group = {x: x for p in pairs for x in p}
    for _ in group:
        for a, b in pairs:
            group[a] = group[b] = min(group[a], group[b])
    linked = {x for a, b in pairs if a != b for x in (a, b)}
    got = {x.node: x.root for x in links.components(spark.createDataFrame(pairs, "u long, v long")).collect()}
    assert got == {x: g for x, g in group.items() if x in linked and x != g}
    star = spark.createDataFrame([(5, 1), (1, 6), (5, 1)], "u long, v long")
    assert sorted(map(tuple, links.components(star).collect())) == [(5, 1), (6, 1)]
    assert links.components(star.where("false")).count() == 0


@pytest.mark.parametrize("one_task", [0, 1_000_000])
def test_components_by_rounds_and_by_one_task(spark, monkeypatch, one_task):
    monkeypatch.setattr(links, "ONE_TASK", one_task)
    r = random.Random(5)
    pairs = [(k, k + 1) for k in range(300)] + [(-9, k) for k in range(1000, 1100)] + [(2000 + r.randrange(400), 2000 + r.randrange(400)) for _ in range(250)]
    root = {x: x for p in pairs for x in p}
    for _ in root:
        for a, b in pairs:
            root[a] = root[b] = min(root[a], root[b])
    r.shuffle(pairs)
    rows = spark.createDataFrame(pairs, "u long, v long").repartition(7)
    group = f"components_{one_task}"
    spark.sparkContext.setJobGroup(group, group)
    got = links.components(rows)
    jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup(group))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert {x.node: x.root for x in got.collect()} == {x: y for x, y in root.items() if x != y}
    if one_task:
        assert jobs <= 8  # a few links are settled without rounds over all tasks


def test_links_take_one_worker_a_task(spark, monkeypatch):
    plans = []

    def cut(df):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return common.cut_lineage(df)

    monkeypatch.setattr(links, "cut_lineage", cut)
    words = [f"w{k}" for k in range(60)]
    rows = [(0, " ".join(words)), (1, " ".join(words[:-1])), (2, " ".join(words[::-1]))]
    assert sorted(x.doc_id for x in simhash.one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()) == [0, 2]
    assert max(part.count("MapInArrow") for plan in plans for part in plan.split("Exchange")) == 1


def test_workers_give_memory_back():
    def used() -> float:
        return int(open("/proc/self/statm").read().split()[1]) * os.sysconf("SC_PAGE_SIZE") / 1e6

    pins = []

    def run(batches):
        for batch in batches:
            parts = [b"x" * k for k in range(1000, 3000) for _ in range(75)]  # 300 MB
            pins.extend(parts[-1:])  # without it the heap's end would be free, which goes back anyway
            del parts
            yield batch

    before = used()
    assert list(common.lean(run)(iter("ab"))) == ["a", "b"]
    assert used() < before + 100


def test_search_plan_covers_every_pair():
    r = np.random.default_rng(2)
    sample = r.integers(0, 1 << 63, 500).astype(np.uint64)
    for radius in (0, 2, 4):
        for n in (1000, 10**9):
            plan = simhash.plan_search(sample, n, radius)
            for _ in range(300):
                flipped = 0
                for b in r.integers(0, 64, radius):
                    flipped |= 1 << int(b)
                assert any(sum(flipped >> b & 1 for b in group) <= t for group, t in plan)


def test_one_of_each(docs, empty):
    kept = simhash.one_of_each(docs)
    assert kept.columns == docs.columns
    rows = kept.collect()
    ids = [r.doc_id for r in rows]
    assert 7 in ids and 8 not in ids and 10 not in ids and None not in ids
    assert 6 in ids and 13 in ids and len(ids) == len(set(ids))
    assert simhash.one_of_each(empty).count() == 0


def jaccard(a, b):
    x, y = ({tuple(t.lower().split()[i : i + 5]) for i in range(max(1, len(t.split()) - 4))} for t in (a, b))
    return len(x & y) / len(x | y)


def test_one_of_each_against_whole_shingle_sets(spark):
    rows, r = [], random.Random(3)
    for k in range(60):
        words = prose(r.choice([30, 150, 600]), 1000 + k).split()
        rows.append(" ".join(words))
        share = r.uniform(0.08, 0.14) if k % 2 else 0.11
        rows += [" ".join(words[: round(len(words) * (1 - share))] + prose(round(len(words) * share), 5000 + 10 * k + j).split()) for j in range(2)]
    frame = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in enumerate(rows)], DOC)
    group, sure = list(range(len(rows))), 0
    for k in range(0, len(rows), 3):
        for a, b in ((k, k + 1), (k, k + 2), (k + 1, k + 2), (k, k + 1)):
            if jaccard(rows[a], rows[b]) >= 0.8:
                sure += 1
                group = [min(group[a], group[b]) if g in (group[a], group[b]) else g for g in group]
    assert 20 < sure < 200
    assert sorted(x.doc_id for x in simhash.one_of_each(frame).collect()) == sorted(set(group))


def test_fingerprint_candidates_are_verified_pair_by_pair(spark, monkeypatch):
    """With all fingerprints equal and no bands, the near pair is found although neither is like the node of the least digest."""
    base = prose(100, 77).split()
    near = [" ".join(base), " ".join([*base[:95], "other", "words", "here"])]
    digest = lambda t: np.uint64(xxhash.xxh3_64_intdigest(t.lower().encode())).astype(np.int64)
    far = next(t for t in (prose(100, 9000 + k) for k in range(500)) if digest(t) < min(map(digest, near)))
    frame = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in enumerate([far, *near])], DOC)
    plain = simhash.fingerprints

    def one_print(*args, **how):
        return plain(*args, **how).withColumn("fp", F.lit(7).cast("long")).withColumn("sketch", F.lit(b"\0" * simhash.BINS * 2))

    monkeypatch.setattr(simhash, "fingerprints", one_print)
    assert sorted(x.doc_id for x in simhash.one_of_each(frame).collect()) == [0, 1]


# 4 and 5 -------------------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def reference():
    public = pytest.importorskip("arbordex._tokenizer_assets")
    import sentencepiece
    from tokenizers import Tokenizer, models

    sp = sentencepiece.SentencePieceProcessor(model_file=public.path(pieces.MODEL))
    t = Tokenizer(models.Unigram([(sp.id_to_piece(i), sp.get_score(i)) for i in range(sp.get_piece_size())], unk_id=0, byte_fallback=True))
    return lambda text: t.encode((" " + text).replace(" ", pieces.MARK)).ids if text else []


def test_pieces_match_the_public_tokenizer(texts, reference):
    v = pieces.vocabulary()
    more = ["  two  spaces\n\n and é日本🤗", "aaaa" * 40, " " * 50] + ["".join(rng.choice(" abetion\né") for _ in range(rng.randrange(200))) for _ in range(60)]
    for t in [t for t in texts if t] + more:
        want = reference(t)
        assert v.encode(t).tolist() == want and v.count_text(t) == len(want) and v.decode(v.encode(t)) == t
    marked = f"a {pieces.MARK}b"
    assert v.decode(v.encode(marked)) == marked and v.encode(None).tolist() == [] and v.count_text("") == 0


@pytest.mark.parametrize("chunk,fan", [(17, 2), (33, 3), (100, 4), (1000, 64)])
def test_scan_gives_the_sequential_ids(docs, empty, monkeypatch, chunk, fan):
    monkeypatch.setattr(pieces, "FAN", fan)
    v = pieces.vocabulary()
    got = {(r.doc_id, tuple(r.ids)) for r in pieces.encoded(docs, chunk=chunk).collect()}
    assert got == {(r.doc_id, tuple(v.encode(r.text).tolist())) for r in docs.collect()}
    assert pieces.encoded(empty).count() == 0 and pieces.token_counts(empty).count() == 0
    back = pieces.decoded(pieces.encoded(docs, chunk=100)).collect()
    assert sorted((str(r.doc_id), r.text) for r in back) == sorted((str(r.doc_id), r.text or "") for r in docs.collect())


def test_max_plus_product_is_associative():
    r = np.random.default_rng(4)
    m = r.integers(-50, 50, (11, 5, 5)).astype(float)
    m[r.random(m.shape) < 0.3] = -np.inf
    state = np.where(np.arange(5) == 0, 0.0, -np.inf)
    for x in m:
        state = (state[:, None] + x).max(0)
    assert pieces.product(m)[0].tolist() == state.tolist()


def test_counts_of_texts_of_any_length(docs):
    v = pieces.vocabulary()
    got = sorted((str(r.doc_id), r.n_tokens) for r in pieces.token_counts(docs).collect())
    assert got == sorted((str(r.doc_id), len(v.encode(r.text))) for r in docs.collect())


def test_segments_by_useful_pieces_are_the_best_with_the_same_ties(monkeypatch):
    r = random.Random(8)
    made = {"".join(r.choice("abc ") for _ in range(r.randrange(2, 6))) for _ in range(60)}
    for scores in ([-1.0, -2.0, -3.0, -4.0], [-0.1, -0.2, -0.3, -0.7]):
        rows = [(c, r.choice(scores), i) for i, c in enumerate("abc ")] + [(t, r.choice(scores), 4 + i) for i, t in enumerate(sorted(made))]
        words = pieces.Vocabulary(rows, list(range(100, 356)), 400)
        assert 4 < len(words.useful) < len(words.automaton)
        for _ in range(500):
            text = "".join(r.choice("abc ") for _ in range(r.randrange(1, 30)))
            best, back = words.forward(text, [0.0])
            assert np.frombuffer(words.segment(text)[1], np.int32).tolist() == words.trace(text, back, len(text))[1]
            assert words.segment(text)[0] == best[-1]
    monkeypatch.setattr(pieces, "_CACHE", 2)
    words = pieces.Vocabulary(rows, list(range(100, 356)), 400)
    for text in ["a", "b", "a", "c", "a", "bb", "a", "cc"]:
        words.segment(text)
        assert len(words.known) <= 2 and len(words.older) <= 2
    assert "a" in words.known or "a" in words.older  # what is asked for again stays
    assert words.segment("aé")[1] == np.array([words.segment("a")[1][0], 100 + 0xC3, 100 + 0xA9], np.int32).tobytes()


# 6 -------------------------------------------------------------------------------------------------------------------------


def test_top_k(spark, monkeypatch):
    monkeypatch.setattr(balltree, "SHARD", 60)
    monkeypatch.setattr(balltree, "BLOCK", 7)
    monkeypatch.setattr(balltree, "LEAF", 8)
    r = np.random.default_rng(1)
    rows = [(i, [float(x) for x in r.normal(size=6).round(1)]) for i in range(300)]
    rows += [(300 + i, rows[3][1]) for i in range(30)] + [(400, None), (401, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (402, [float("nan")] * 6), (403, [float("inf")] + [0.0] * 5), (None, [0.0] * 6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = sorted((x.query_id, x.rank, x.vec_id, x.score) for x in balltree.top_k(df, df.where("vec_id % 20 = 0"), 20).collect())
    con = duckdb.connect()
    embeddings = df.toPandas()  # noqa: F841
    whole = {i: np.floor(64 * np.array(v, dtype=np.float32).astype(float)).astype(int) for i, v in rows if i is not None and i < 400}
    want = []
    for q in whole:
        if q % 20 == 0:
            best = sorted((-int(whole[q] @ whole[c]), c) for c in whole if c != q)[:20]
            want += [(q, k, c, -s) for k, (s, c) in enumerate(best, 1)]
    assert got == sorted(want)
    assert balltree.top_k(df.limit(0), df.limit(0), 20).count() == 0
    big = spark.createDataFrame([(i, [float(2**24 + i * 7 % 11), float(-(2**24) + i)]) for i in range(90)], "vec_id long, embedding array<double>")
    exact = {r.vec_id: [int(64 * x) for x in r.embedding] for r in big.collect()}
    want = [(q, k, c, -s) for q in exact if q % 20 == 0 for k, (s, c) in enumerate(sorted((-sum(a * b for a, b in zip(exact[q], exact[c], strict=True)), c) for c in exact if c != q)[:5], 1)]
    assert sorted(tuple(x) for x in balltree.top_k(big, big.where("vec_id % 20 = 0"), 5).collect()) == sorted(want)
    assert len([1 for x in balltree.top_k(df.where("vec_id < 10"), df.where("vec_id = 0"), 20).collect()]) == 9
    con.close()


# 7 -------------------------------------------------------------------------------------------------------------------------


def test_quality(spark, empty):
    rows, labels = [], []
    for i in range(240):
        bad, toxic = i % 4 == 0, i % 9 == 1
        text = "!! ".join(prose(40).upper().split()) if bad else prose(60)
        rows.append((i, text + (" rotten fool" if toxic else ""), "en", f"src{i % 5}", 0))
        labels.append((i, 0 if bad else 1, 1 if toxic else 0))
    rows += [(1000, None, None, None, None), (1001, "", "en", "src1", 0), (0, rows[0][1], "en", "src0", 0)]
    labels += [(None, 1, 0), (3, None, None), (0, 0, 0)]
    docs = spark.createDataFrame(rows, DOC)
    lab = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = quality.judged(docs, lab).collect()
    assert len(got) == len(rows)
    right = sum(r.keep == (r.doc_id % 4 != 0 and r.doc_id % 9 != 1) for r in got if r.doc_id < 1000)
    assert right / (len(rows) - 2) > 0.97
    kept = quality.kept(docs, lab)
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect()) == sorted(r.doc_id for r in got if r.keep)
    assert quality.judged(empty, lab).count() == 0
    assert all(r.keep for r in quality.judged(docs, lab.limit(0)).collect())


def test_posteriors_against_plain_numbers(spark, monkeypatch):
    """Shrinkage and posterior worked out row by row in plain Python; once more with no site broadcast and every site hot."""
    r = np.random.default_rng(8)
    rows = []
    for i in range(500):
        host = f"h{int(r.zipf(1.7)) % 9}"
        rows.append((host, f"{host}/{r.integers(3)}", float(r.beta(2, 1)), float(r.beta(1, 6))))
    frame = spark.createDataFrame(rows, "host string, path string, good double, toxic double")
    want = {}
    for t, col in (("good", 2), ("toxic", 3)):
        hosts, paths = defaultdict(list), defaultdict(list)
        for x in rows:
            hosts[x[0]].append(x[col])
            paths[x[:2]].append(x[col])
        prior = np.mean([x[col] for x in rows])

        def strength(groups):  # (mean, n, parent's mean)
            beyond = sum((m - p) ** 2 * n - p * (1 - p) for m, n, p in groups)
            spread = max(beyond / sum(n - 1 for _, n, _ in groups), 0.0)
            return float(np.clip(np.mean([p * (1 - p) for *_, p in groups]) / spread - 1, 1.0, 1e6)) if spread > 0 else 1e6

        k_host = strength([(np.mean(v), len(v), prior) for v in hosts.values()])
        rate = {h: (sum(v) + k_host * prior) / (len(v) + k_host) for h, v in hosts.items()}
        k_path = strength([(np.mean(v), len(v), rate[h]) for (h, _), v in paths.items()])
        logit = lambda x: np.log(np.clip(x, 1e-6, 1 - 1e-6) / (1 - np.clip(x, 1e-6, 1 - 1e-6)))
        for x in rows:
            v = paths[x[:2]]
            path = (sum(v) + k_path * rate[x[0]]) / (len(v) + k_path)
            want[(t, *x)] = 1 / (1 + np.exp(-(logit(x[col]) - logit(prior) + logit(path))))
    for sites, hot in ((100_000, 10_000), (0, 3)):
        monkeypatch.setattr(quality, "SITES", sites)
        monkeypatch.setattr(common, "HOT_ROWS", hot)
        got = quality._posterior(frame, quality.site_posteriors(frame)).collect()
        assert len(got) == len(rows)
        for x in got:
            good, toxic = want[("good", x.host, x.path, x.good, x.toxic)], want[("toxic", x.host, x.path, x.good, x.toxic)]
            assert abs(x.p_good - good) < 1e-9 and abs(x.p_toxic - toxic) < 1e-9 and x.keep == (good > 0.5 and toxic < 0.5)


def test_sparse_sites_shrink(spark):
    rows = [("h1", "h1/a", 0.9, 0.0)] * 400 + [("h1", "h1/b", 0.0, 0.0)] + [("h2", "h2/a", 0.2, 0.0)] * 400
    sites = {r.path: r for r in quality.site_posteriors(spark.createDataFrame(rows, "host string, path string, good double, toxic double")).collect()}
    assert 0.85 < sites["h1/a"].path_good < 0.91 and 0.19 < sites["h2/a"].path_good < 0.25
    assert sites["h1/b"].path_good > 0.1


# 8 -------------------------------------------------------------------------------------------------------------------------


def test_urls(spark):
    cases = [
        ("http://www.Example.com/en/1?x", "www.example.com", "/en/1", "www.example.com/en/", "allow"), ("https://a.example.com/en/", "a.example.com", "/en/", "example.com/en/", "block"),
        ("http://x.net/es/a#b", "x.net", "/es/a", "net/es/", "block"), ("http://notnet/es/", "notnet", "/es/", None, "allow"), ("http://a.com", "a.com", "", None, "allow"), ("http://com/", "com", "/", "com/", "allow"),
        ("no scheme", "", "", None, "allow"), ("", "", "", None, "allow"), (None, "", "", None, "allow"), ("x://", "", "", None, "allow"), ("a://b://net/fr/", "b:", "//net/fr/", None, "allow"), ("http://é.NET/fr/", "é.net", "/fr/", "net/fr/", "block"),
    ]
    df = spark.createDataFrame([(i, c[0], "keep") for i, c in enumerate(cases)] + [(0, cases[0][0], "keep")], "page_id long, url string, verdict string")
    for most in (10, 0):
        got = urls.judge(df, max_rules=most).select("row.page_id", "row.verdict", "host", "path", "rule", urls.F.col("verdict").alias("v")).collect()
        assert sorted((r.page_id, r.host, r.path, str(r.rule), r.v) for r in got) == sorted((i, *c[1:3], str(c[3]), c[4]) for i, c in [*enumerate(cases), (0, cases[0])])
    assert urls.judge(df.limit(0)).count() == 0
    array = urls.DigestArray([("a", "/", "block"), ("b", "/", "allow")])
    array.texts = ["x\0/", "y\0/"]  # same digests, other texts: a collision is not a match
    assert array.find(["a\0/", "b\0/"]).tolist() == [-1, -1]


# 9 -------------------------------------------------------------------------------------------------------------------------


def test_leaks(spark, docs, empty):
    items = [(1, "what did the alpha9 do. it ran over the hill and far away today"), (2, "short one"), (3, ""), (4, None), (5, prose(50, 77)), (5, prose(50, 77)), (None, "nobody")] + [(10 + i, prose(12, 300 + i)) for i in range(9)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    hidden = [(500, prose(90) + " " + items[0][1].upper() + "! " + prose(90), "en", "s", 0), (501, prose(40) + items[4][1] + prose(300), "en", "s", 0), (502, "it ran over the hill", "en", "s", 0)]
    both = docs.unionByName(spark.createDataFrame(hidden, DOC))
    want = {(500, 1), (501, 5)}
    scores = set()
    for block in (1000, 5, 2):
        rows = leaks.leaks(both, bench, block_items=block).collect()
        assert {(r.doc_id, r.item_id) for r in rows} == want
        scores.add(tuple(sorted((r.doc_id, r.item_id, round(r.score, 9), r.overlap, r.question_overlap, r.answer_overlap) for r in rows)))
        clean = leaks.without_leaks(both, bench, block_items=block)
        assert clean.columns == docs.columns and clean.count() == both.count() - 2
    assert len(scores) == 1  # however the items are dealt to indexes
    unnamed = leaks.leaks(both, spark.createDataFrame([(None, items[0][1])], "item_id long, text string")).collect()
    assert [(r.doc_id, r.item_id) for r in unnamed] == [(500, None)]
    assert leaks.leaks(empty, bench).count() == 0 and leaks.leaks(docs, bench.limit(0)).count() == 0


def test_wand_retrieves_all_above_the_threshold():
    items = [(i, prose(rng.randrange(5, 30))) for i in range(120)]
    index = leaks.ItemIndex(items, 0.4)
    for _ in range(60):
        words = leaks.words_of(prose(rng.randrange(5, 60)) + " " + (rng.choice(items)[1] if rng.random() < 0.5 else ""))
        terms = [index.terms[w] for w in words if w in index.terms]
        scores = defaultdict(float)
        for t in set(terms):
            for i, v in zip(index.items[t], index.impacts[t], strict=True):
                scores[i] += v
        want = sorted(i for i, s in scores.items() if s >= 0.4 - 1e-9)
        assert sorted(i for i, _ in index.retrieve(terms)) == want
        whole = np.array([index.terms.get(w, len(index.terms)) for w in words][: 2 * index.longest])
        best = max((s for i, s in scores.items()), default=0)
        if len(words) <= 2 * index.longest and best >= 0.4:
            assert 0 in index.promising(whole)


# 10 ------------------------------------------------------------------------------------------------------------------------


def brute_lines(rows):
    keys = defaultdict(set)
    cut = lambda t: (t or "").split("\n")
    key = lambda x: "".join(c.lower() if c in urls.UPPER else c for c in x.strip(lines.BLANK))
    for doc, t in rows:
        for x in cut(t):
            if len(key(x)) >= 40:
                keys[key(x)].add(-1 if doc is None else doc)
    out = []
    for doc, t in rows:
        stay = [x for x in cut(t) if len(keys.get(key(x), ())) < 5 or max(keys[key(x)]) == (-1 if doc is None else doc)]
        out.append((str(doc), len(cut(t)), len(cut(t)) - len(stay), hashlib.sha256("\n".join(stay).encode()).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("partitions", ["4", "37"])
def test_lines(spark, docs, empty, partitions):
    hot = "a very common line that more than a third of all rows have in them"
    rows = [(r.doc_id, r.text) for r in docs.collect()] + [(1000 + k, f"{hot}\n{prose(12, k)}\n{hot}") for k in range(60)]
    spark.conf.set("spark.sql.shuffle.partitions", partitions)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    derive = lambda t, keep: hashlib.sha256(lines.kept_text(t or "", keep).encode()).hexdigest()
    got = lines.keep_bitmaps(df, derive=derive).select("row.doc_id", "n_lines", "n_dropped", "derived").collect()
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert sorted((str(r.doc_id), r.n_lines, r.n_dropped, r.derived) for r in got) == brute_lines(rows)
    kept = lines.without_repeated_lines(docs)
    assert kept.columns == docs.columns and kept.where("text IS NULL").count() == 1
    assert lines.keep_bitmaps(empty).count() == 0


def test_clashing_names(docs):
    odd = docs.withColumn("row", F.lit("r")).withColumn("keep", F.lit(1)).withColumn("doc", F.lit(2)).withColumn("node", F.lit(3)).withColumn("host", F.lit("h"))
    assert lines.without_repeated_lines(odd).columns == odd.columns
    assert simhash.one_of_each(odd).columns == odd.columns
    assert sorted(simhash.one_of_each(odd).select("row", "node").distinct().collect()) == [("r", 3)]


@pytest.mark.parametrize("name", [n for n in queries.ORACLE_SQL if n != "op2_sharding"])
def test_queries_with_sql(spark, tiny, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    want, got = con.execute(queries.ORACLE_SQL[name]).df(), queries.QUERIES[name](spark, tiny).toPandas()
    order = sorted(want.columns)
    norm = lambda df: sorted(repr(tuple(None if x != x else x for x in r)) for r in df[order].astype(object).itertuples(index=False, name=None))
    assert norm(got) == norm(want)


def test_pipeline(spark, tiny):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, tiny).collect()
    ids = [r.doc_id for r in out]
    assert len(ids) == len(set(ids)) and 50 < len(ids) < 200
    assert [n for n, _ in corpus_pipeline.STAGES][2].startswith("near")
