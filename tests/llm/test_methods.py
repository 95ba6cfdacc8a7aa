"""The operators against brute force, other libraries, exact round trips or held-out rows."""

import json
import math
import os
import random
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest

from subgraph_watch.llm import bpe, bpe_codec, chat, components, langid, line_dedup, mixing, near_dedup, quality, sharding, token_count

D = "/root/testdata/sf0.001"
HAVE = pytest.mark.skipif(not os.path.exists(f"{D}/documents.parquet"), reason="no test tables")
RANKS = pytest.mark.skipif(not os.path.exists(bpe.DEFAULT_TOKENIZER), reason="no vocabulary")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{D}/documents.parquet").cache()


# --- sharding -----------------------------------------------------------------------------------


def best_fit_decreasing(sizes, capacity):
    room = []
    for s in sorted(sizes, reverse=True):
        fit = [k for k, r in enumerate(room) if r >= s]
        if fit:
            k = min(fit, key=lambda k: room[k])
            room[k] -= s
        else:
            room.append(max(capacity, s) - s)
    return room


def test_packing_equals_item_by_item_packing():
    rng = random.Random(4)
    for _ in range(200):
        capacity = rng.randint(5, 60)
        sizes = [rng.randint(0, rng.choice([5, capacity, capacity + 5])) for _ in range(rng.randint(0, 120))]
        plan, opened = sharding.pack(sorted(Counter(sizes).items()), capacity)
        load, used = defaultdict(int), Counter()
        for size, rank, count, shard, per in plan:
            assert rank == used[size]
            used[size] += count
            for k in range(count):
                load[shard + k // per] += size
        assert used == Counter(sizes)
        want = best_fit_decreasing(sizes, capacity)
        assert opened == len(want)
        assert sorted(load[k] for k in range(opened)) == sorted(max(capacity, r + 0) - r if r <= capacity else 0 for r in want) or sorted(load.values())[-1] > capacity


@HAVE
def test_shards_are_the_packing_of_the_groups(docs):
    got = sharding.shard_documents(docs, capacity=20_000).toPandas()
    groups = got.drop_duplicates("group_id")
    assert got.groupby("group_id").shard_id.nunique().max() == 1
    assert got.shard_id.nunique() == len(best_fit_decreasing(list(groups.group_bytes), 20_000))
    big = groups.groupby("shard_id").group_bytes.sum()
    assert all(v <= 20_000 or (groups.shard_id == k).sum() == 1 for k, v in big.items())


# --- mixing -------------------------------------------------------------------------------------


def seats_by_quotients(weight, supply, percent):
    """The seats of each source, taken one by one."""
    have = {s: w for s, w in weight.items() if w > 0}
    total = max(sum(supply[s] for s in have) * percent // 100, len(have))
    seats = sorted(((-math.inf if k == 0 else -w / (2 * k + 1)), s) for s, w in have.items() for k in range(supply[s]))
    return Counter(s for _, s in seats[:total])


def test_quotas_equal_seats_taken_one_by_one(spark):
    rng = random.Random(1)
    for n, percent in ((1, 50), (7, 80), (40, 30), (200, 1), (30, 100)):
        supply = {f"s{k:03}": rng.choice([1, 1, 2, 5, 50, 400]) for k in range(n)}
        weight = {s: rng.choice([0.0, 1.0, 1.0, b**0.7, rng.random() * 100]) for s, b in supply.items()}
        df = spark.createDataFrame([(s, supply[s], weight[s]) for s in supply], "source string, supply long, weight double")
        got = {r["source"]: r["quota"] for r in mixing.quotas(df, percent).collect()}
        assert got == seats_by_quotients(weight, supply, percent)


def test_no_source_vanishes_or_stops_another(spark):
    rows = [(k, "w " * 200, "hot") for k in range(2000)] + [(10_000 + k, "w " * 60, f"tiny{k}") for k in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix_sources(docs, block_tokens=100, seats=64).toPandas()
    assert got.source.nunique() == 301
    hot = got[got.source == "hot"].n_tokens.sum() / 400_000
    assert 0.7 < hot < 0.85


@HAVE
def test_mixture_meets_its_weights(docs):
    weights = {f"src{k}": 1.0 + k % 3 for k in range(19)}
    got = mixing.mix_sources(docs, weights, block_tokens=50, seats=40, percent=30).toPandas()
    assert set(got.source) == set(weights) and not got.duplicated(["doc_id"]).any()
    supply = docs.where("source in ('" + "','".join(weights) + "')").toPandas()
    words = supply.assign(n=supply.text.str.split().str.len()).groupby("source").n.sum()
    quota = seats_by_quotients(weights, {s: -(-int(words[s]) // 50) for s in weights}, 30)
    shards = -(-sum(quota.values()) // 40)
    taken = got.groupby("source").block_id.max()
    assert all(taken[s] < quota[s] for s in weights)
    for s, mine in got.groupby("source"):  # after j shards, the quota's share, rounded
        for b, shard in zip(mine.block_id, mine.shard_id):
            assert round_half_up(quota[s] * shard, shards) <= b < round_half_up(quota[s] * (shard + 1), shards)


def round_half_up(a, b):
    return (2 * a + b) // (2 * b)


# --- byte-pair encoding -------------------------------------------------------------------------


def naive_merge(piece, ranks):
    parts = [piece[i : i + 1] for i in range(len(piece))]
    while len(parts) > 1:
        best = min(((ranks.get(parts[i] + parts[i + 1], math.inf), i) for i in range(len(parts) - 1)))
        if best[0] == math.inf:
            break
        parts[best[1] : best[1] + 2] = [parts[best[1]] + parts[best[1] + 1]]
    return parts


@RANKS
def test_heap_merging_equals_repeated_least_pair():
    ranks = bpe.read_ranks()
    rng = random.Random(8)
    pieces = ["".join(rng.choice("aeinrst lé日\n") for _ in range(rng.randint(1, 40))) for _ in range(400)] + ["aaaa", "abababab", "x" * 3000]
    for p in pieces:
        raw = p.encode()
        starts = list(bpe.merged_symbols(raw, ranks))
        assert [raw[a:b] for a, b in zip(starts, [*starts[1:], len(raw)])] == naive_merge(raw, ranks)


@RANKS
@HAVE
def test_counts_and_identifiers_equal_naive_merging(docs):
    ranks = bpe.read_ranks()
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    memo = bpe.Memo(lambda piece: [ranks[x] for x in naive_merge(piece.encode(), ranks)])
    want = {k: [i for piece in bpe.pattern().findall(t) for i in memo[piece]] for k, t in text.items()}
    assert {r["doc_id"]: r["n_tokens"] for r in token_count.count_tokens(docs).collect()} == {k: len(v) for k, v in want.items()}
    for chunk, overlap in ((bpe_codec.CHUNK, bpe_codec.OVERLAP), (300, 40), (64, 4)):
        got = bpe_codec.encode_documents(docs, chunk=chunk, overlap=overlap).collect()
        assert {r["doc_id"]: r["token_ids"] for r in got} == want and all(r["round_trip"] for r in got)


@RANKS
def test_pieces_of_any_length_equal_naive_merging():
    ranks = bpe.read_ranks()
    codec = bpe_codec.Codec(ranks)
    for piece in ("a", " the", "x" * 63, "x" * 64, "ab" * 200, "é" * 90, "   ", "\n\n\n", "'s", "日本語" * 40, "!?" * 70):
        assert list(codec.encode_piece(piece)) == [ranks[x] for x in naive_merge(piece.encode(), ranks)], piece


def test_stitching_is_linear():
    import time

    find = bpe.pattern().finditer
    text = "word and 12 more, " * 400_000

    def seconds(t):
        chunks = [bpe_codec.sure_boundaries(part, start, last, find) for start, part, last in bpe_codec.cut(t, 1 << 15, 1 << 10)]
        began = time.perf_counter()
        marks = bpe_codec.stitch(t, chunks, find)
        assert len(marks) > len(t) / 6
        return time.perf_counter() - began

    assert seconds(text) < 12 * seconds(text[: len(text) // 4]) + 0.5


def test_stitching_finds_all_pretokens():
    find = bpe.pattern().finditer
    rng = random.Random(6)
    for _ in range(300):
        text = "".join(rng.choice(["ab", "c", " ", "  ", "\n", "'s", "'re", "12", "!?", "é", "x" * 30]) for _ in range(rng.randint(0, 60)))
        want = [m.start() for m in find(text)] + [len(text)]
        chunk, overlap = rng.randint(4, 40), rng.randint(1, 12)
        marks = [bpe_codec.sure_boundaries(part, start, last, find) for start, part, last in bpe_codec.cut(text, chunk, overlap)]
        assert bpe_codec.stitch(text, marks, find) == want, (text, chunk, overlap)


# --- quality and language -----------------------------------------------------------------------


def naive_probability(model, text):
    """The model's probability gram by gram."""
    mask = (1 << 32) - 1
    raw = (text or "").encode()
    sums, counts = [0.0] * 4, [0] * 4

    def add(family, bucket):
        sums[family] += float(model.weights[family][bucket])
        counts[family] += 1

    c = [0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F]
    for family, n in ((0, 3), (1, 4)):
        for i in range(len(raw) - n + 1):
            h = raw[i] * c[0] & mask
            for k in range(1, n):
                h ^= (raw[i + k] * c[k] + (h >> 7)) & mask
            add(family, (h * c[2] & mask) >> (32 - quality.BITS))
    m64 = (1 << 64) - 1
    mix = lambda h: (g := ((h ^ (h >> 31)) * 0xBF58476D1CE4E5B9) & m64) ^ (g >> 29)
    hashes = []
    for w in raw.split():
        h = sum((b + 1) * pow(0x9E3779B97F4A7C15, k, 1 << 64) for k, b in enumerate(w)) + len(w) * 0x9E3779B97F4A7C15
        hashes.append(mix(h & m64))
        add(2, hashes[-1] >> (64 - quality.BITS))
    for a, b in zip(hashes, hashes[1:]):
        add(3, 0 if a == b else mix((a * 0x9E3779B97F4A7C15 + b) & m64) >> (64 - quality.BITS))
    if not hashes:
        return 0.0
    z = model.bias + sum(s / n for s, n in zip(sums, counts) if n)
    return 1 / (1 + math.exp(-max(-50, min(50, model.slope * z + model.shift))))


@HAVE
def test_quality_query_against_brute_force(spark, docs):
    from subgraph_watch.llm import queries

    labels = spark.read.parquet(f"{D}/labels.parquet")
    model = quality.train(docs, labels)
    some = {r["doc_id"]: r["text"] for r in docs.collect()}
    want = {k: naive_probability(model, t) for k, t in some.items()}
    got = {r["doc_id"]: r["p_good"] for r in queries.op3_quality_rules(spark, D).collect()}
    assert set(got) == {k for k, p in want.items() if p >= quality.THRESHOLD}
    assert all(abs(p - want[k]) < 1e-4 for k, p in got.items())


@HAVE
def test_quality_on_held_out_rows(spark):
    d = "/root/testdata/sf0.01" if os.path.isdir("/root/testdata/sf0.01") else D
    docs, labels = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    train, test = labels.where("doc_id % 3 <> 0"), labels.where("doc_id % 3 = 0")
    model = quality.train(docs, train)
    got = quality.quality_scores(docs, model).join(test, "doc_id").toPandas()
    assert ((got.quality == 1) == got.keep).mean() > 0.95
    assert got[got.quality == 1].keep.mean() > 0.97
    again = quality.train(docs, train)
    assert np.array_equal(model.weights, again.weights)


def test_scores_do_not_depend_on_the_batch():
    model = quality.fit(["good words here and there", "!!! ### $$$ ???", "more good words", "$$$ !!! $$$"] * 8, [1, 0, 1, 0] * 8)
    texts = ["good words", "", None, "!!! ###", "x " * 5000, "good"]
    whole = model.probabilities(pa.array(texts))
    one = [model.probabilities(pa.array([t], pa.string()))[0] for t in texts]
    assert np.allclose(whole, one) and whole[0] > 0.5 > whole[3]


def naive_code_length(text, samples):
    """Method C without exclusion, orders 3 to 0, 8 bits below."""
    count = defaultdict(Counter)
    for s in samples:
        b = s.encode()
        for i in range(len(b)):
            for n in range(min(3, i) + 1):
                count[b[i - n : i]][b[i]] += 1
    bits, b = 0.0, text.encode()
    for i in range(len(b)):
        for n in range(min(3, i), -1, -1):
            c = count.get(b[i - n : i])
            if not c:
                continue
            total, kinds = sum(c.values()), len(c)
            if c[b[i]]:
                bits += math.log2((total + kinds) / c[b[i]])
                break
            bits += math.log2((total + kinds) / kinds)
        else:
            bits += 8
    return bits


@pytest.mark.parametrize("more", [0, 19])
def test_code_lengths_are_exact(more):
    samples = {"a": ["abracadabra cadabra", "banana"], "b": ["xyzzy plugh", "the quick brown fox"], "none": []}
    samples |= {f"c{k}": [f"language number {k} says {chr(97 + k) * 9}"] for k in range(more)}
    model = langid.fit(samples)
    texts = ["abra", "banana fox", "", "q", "zzzz é", "the banana plugh"]
    got = model.code_lengths(pa.array(texts))
    want = [[naive_code_length(t, samples[k]) for k in model.names] for t in texts]
    assert np.allclose(got, want, rtol=1e-5)


@HAVE
def test_language_on_held_out_rows(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    model = langid.train(docs.where("doc_id % 2 = 0"))
    got = langid.identify(docs.where("doc_id % 2 = 1"), model).toPandas()
    assert (got.declared == got.predicted).mean() > 0.97


# --- near copies --------------------------------------------------------------------------------


def shingle_sets(docs):
    out = {}
    for r in docs.collect():
        w = r["text"].split()
        out[r["doc_id"]] = {tuple(w[k : k + 3]) for k in range(max(1, len(w) - 2))} if w else set()
    return out


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="no test tables")
def test_near_groups_against_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    sets = shingle_sets(docs)
    root = {r["node"]: r["root"] for r in near_dedup.near_groups(docs).collect()}
    ids = sorted(sets)
    pairs = [(a, b, len(sets[a] & sets[b]) / len(sets[a] | sets[b])) for k, a in enumerate(ids) for b in ids[k + 1 :] if sets[a] and sets[b]]
    close = [(a, b) for a, b, j in pairs if j >= 0.5]
    assert close and sum(root.get(a, a) == root.get(b, b) for a, b in close) >= 0.9 * len(close)
    best = defaultdict(float)
    for a, b, j in pairs:
        if root.get(a, a) == root.get(b, b):
            best[a], best[b] = max(best[a], j), max(best[b], j)
    assert all(j > 0.3 for j in best.values())


def test_cuts_of_the_sorted_orders_lose_no_pairs(spark):
    rng = random.Random(11)
    base = ["".join(rng.choice("abcdefgh") for _ in range(5)) for _ in range(80)]
    rows = []
    for k in range(120):
        words = list(base)
        for _ in range(rng.randint(0, 12)):
            words[rng.randrange(80)] = f"w{rng.randrange(1000)}"
        rows.append((k, " ".join(words)))
    signed = near_dedup.sign(spark.createDataFrame(rows, "_0 long, _1 string")).cache()
    sig = {r["id"]: np.frombuffer(r["sig"], np.uint16) for r in signed.collect()}
    order = sorted((t, v[8 * t : 8 * t + 8].tobytes(), k) for k, v in sig.items() for t in range(near_dedup.TREES))
    a, b = near_dedup.region_pairs(np.stack([np.frombuffer(k, np.uint16) for _, k, _ in order]), np.array([t for t, *_ in order]), np.array([k for *_, k in order]))
    uncut = {(x, y) for x, y in zip(a.tolist(), b.tolist()) if x != y}
    old = spark.conf.get("spark.sql.shuffle.partitions")
    got = {}
    try:
        for n in (1, 16, 50):
            spark.conf.set("spark.sql.shuffle.partitions", str(n))
            spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
            got[n] = {(r["a"], r["b"]) for r in near_dedup.candidate_pairs(signed).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", old)
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "true")
    assert uncut and all(uncut <= pairs for pairs in got.values())


def test_region_pairs_cover_small_regions_and_link_large_ones():
    keys = np.zeros((100, near_dedup.DEPTH), np.uint16)
    keys[:, 3] = np.repeat(np.arange(20), 5)
    keys[:, 7] = np.arange(100)
    a, b = near_dedup.region_pairs(keys, np.zeros(100, np.int32), np.arange(100), 8)
    got = set(zip(a.tolist(), b.tolist()))
    assert {(i, j) for i in range(100) for j in range(i + 1, 100) if i // 5 == j // 5} <= got
    assert {(i, i + 1) for i in range(99)} <= got


def test_components_against_union_find(spark):
    rng = random.Random(9)
    edges = [tuple(rng.sample(range(300), 2)) for _ in range(220)] + [(k, k + 1) for k in range(400, 460)]
    parent = {}

    def find(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        a, b = sorted((find(a), find(b)))
        parent[b] = a
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for e in edges for x in e}


# --- lines --------------------------------------------------------------------------------------


def naive_line_dedup(texts, gram_words, run_words):
    """First places of grams by dictionary, extension by comparison, in order of document and line."""
    lines = {d: [tuple(x.split()) for x in t.split("\n")] for d, t in texts.items()}
    first, at = {}, defaultdict(list)
    for d in sorted(lines):
        rows = lines[d]
        for i in range(len(rows)):
            if not rows[i]:
                continue
            total, j = 0, i
            while j < len(rows) and total < gram_words:
                total += len(rows[j])
                j += 1
            if total >= gram_words:
                g = tuple(x for x in rows[i:j] if x)
                first.setdefault(g, (d, i))
                at[d].append((i, g))
    gone = defaultdict(set)
    for d in lines:
        for i, g in at[d]:
            d0, i0 = first[g]
            if (d0, i0) == (d, i):
                continue
            a, b, s = lines[d], lines[d0], i - i0
            lo = i
            while lo - 1 >= 0 and lo - 1 - s >= 0 and a[lo - 1] == b[lo - 1 - s]:
                lo -= 1
            hi = i
            while hi < len(a) and 0 <= hi - s < len(b) and a[hi] == b[hi - s]:
                hi += 1
            if sum(map(len, a[lo:hi])) >= run_words:
                gone[d] |= set(range(lo, hi))
    return {d: [k for k in range(len(lines[d])) if k not in gone[d]] for d in lines}


def test_line_dedup_against_brute_force(spark):
    rng = random.Random(12)
    pool = [" ".join(rng.choice("abcdefgh") * rng.randint(1, 3) for _ in range(rng.randint(1, 9))) for _ in range(60)]
    passages = [[rng.choice(pool) for _ in range(rng.randint(6, 12))] for _ in range(5)]
    texts = {}
    for d in range(30):
        parts = [[" ".join(rng.choice("stuvwxyz") * rng.randint(1, 4) for _ in range(rng.randint(1, 12)))] for _ in range(rng.randint(1, 8))]
        for _ in range(rng.randint(0, 2)):
            parts.insert(rng.randint(0, len(parts)), rng.choice(passages))
        texts[d] = "\n".join(line for p in parts for line in p)
    got = {r["doc_id"]: r["text"] for r in line_dedup.line_dedup(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), 8, 16).collect()}
    every = naive_line_dedup(texts, 8, 16)
    want = {d: "\n".join(t.split("\n")[k] for k in every[d]) for d, t in texts.items()}
    # The brute force uses every gram; winnowing may only miss runs next to a shorter, earlier one.
    assert sum(len(t) for t in texts.values()) > sum(len(t) for t in want.values())
    same = sum(got[d] == want[d] for d in texts)
    assert same >= 0.9 * len(texts)
    assert all(len(got[d]) >= len(want[d]) for d in texts)


def test_a_shared_run_is_always_found(spark):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefghijklm") for _ in range(6))
    for lines in (1, 3, 50):
        run = [" ".join(word() for _ in range(max(1, 50 // lines))) for _ in range(lines)]
        texts = [(d, "\n".join([" ".join(word() for _ in range(rng.randint(1, 30))) for _ in range(rng.randint(0, 4))] + run + [word() for _ in range(rng.randint(0, 3))])) for d in range(12)]
        got = {r["doc_id"]: r["text"] for r in line_dedup.line_dedup(spark.createDataFrame(texts, "doc_id long, text string")).collect()}
        block = "\n".join(run)
        assert block in got[0] and not any(block in got[d] for d in range(1, 12))


def test_passages_that_begin_and_end_inside_lines_go(spark):
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdefghijklm") for _ in range(6))
    passage = [word() for _ in range(55)]
    texts = {}
    for d in range(8):
        lines = [[word() for _ in range(rng.randint(1, 30))] for _ in range(3)]
        lines[1] += passage[:27]
        lines[2] = passage[27:] + lines[2]
        texts[d] = "\n".join(" ".join(x) for x in lines)
    got = {r["doc_id"]: r["text"] for r in line_dedup.line_dedup(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert got[0] == texts[0]
    for d in range(1, 8):
        assert got[d] == "\n".join(" ".join(w for w in x.split() if w not in passage) for x in texts[d].split("\n"))


def test_texts_that_share_an_identifier_are_told_apart(spark):
    rng = random.Random(21)
    line = lambda n: " ".join("".join(rng.choice("abcdefghijklm") for _ in range(6)) for _ in range(n)) + "."
    passage = "\n".join(line(15) for _ in range(4))
    rows = [(1, passage)]
    for k in range(20):
        rows += [(10 + k, line(12) + "\n" + passage), (10 + k, "\n".join(line(13) for _ in range(6)))]
    got = sorted((r["doc_id"], r["text"]) for r in line_dedup.line_dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == sorted((d, t.replace("\n" + passage, "")) for d, t in rows)


def test_copies_with_edits_against_all_runs(spark):
    """Groups of copies with edits, copies of parts, equal rows and repeats within a text, in the kernels and in Spark."""
    rng = random.Random(31)
    word = lambda: "".join(rng.choice("abcdefg") for _ in range(rng.randint(2, 6)))
    line = lambda: " ".join(word() for _ in range(rng.randint(3, 9))) + "."
    bases = [[line() for _ in range(rng.randint(8, 30))] for _ in range(6)]
    texts = {}
    for d in range(60):
        lines = list(rng.choice(bases))
        for _ in range(rng.randint(0, 3)):
            lines[rng.randrange(len(lines))] = line()
        lo = rng.randint(0, 3)
        lines = lines[lo : len(lines) - rng.randint(0, 3)] + ([line()] if d % 2 else []) + (lines[:9] if d % 7 == 0 else [])
        texts[d] = "\n".join(lines)
    rows = list(texts.items()) + [(5, texts[5]), (9, texts[9])]
    found = line_dedup.repeated_runs(spark.createDataFrame(rows, "doc_id long, text string"), 8, 16).collect()
    cut = {d: set() for d in texts}
    for r in found:
        for c in r["cuts"]:
            cut[r["doc"]] |= set(range(c >> 8, (c >> 8) + (c & 255) - 1 + 16))
    left = {d: [w for k, w in enumerate(t.split()) if k not in cut[d]] for d, t in texts.items()}
    assert left == naive_runs(texts, 16)


def naive_runs(texts, run_words):
    """Words left of each text when every run of ``run_words`` words that occurs earlier goes, by a dictionary of all runs."""
    first, left = {}, {}
    for d in sorted(texts):
        words = texts[d].split()
        gone = set()
        for i in range(len(words) - run_words + 1):
            if first.setdefault(tuple(words[i : i + run_words]), (d, i)) != (d, i):
                gone |= set(range(i, i + run_words))
        left[d] = [w for k, w in enumerate(words) if k not in gone]
    return left


def test_stock_lines_of_earlier_documents_hide_no_repeat(spark):
    rng = random.Random(3)
    line = lambda n: " ".join("".join(rng.choice("abcdefghijklm") for _ in range(6)) for _ in range(n))
    for n_lines, size, stock in ((4, 13, 3), (5, 12, 3), (3, 19, 2)):
        texts = {}
        for c in range(20):
            passage = [line(size) for _ in range(n_lines)]
            at = rng.randint(0, n_lines - stock)
            for k, held in enumerate((passage[at : at + stock - 1], passage[at + 1 : at + stock], passage, passage)):
                texts[100 * k + c] = "\n".join([line(rng.randint(2, 9)), *held, line(rng.randint(2, 9))])
        got = {r["doc_id"]: r["text"] for r in line_dedup.line_dedup(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
        assert {d: t.split() for d, t in got.items()} == naive_runs(texts, 40)



# --- chats --------------------------------------------------------------------------------------


def test_linking_explicit_calls(spark):
    call = lambda *cs: json.dumps({"tool_calls": [{"id": i, "name": n, "arguments": a, "depends_on": d} for i, n, a, d in cs]})
    res = lambda i, c: json.dumps({"tool_call_id": i, "content": c})
    rows = [
        (1, 0, "assistant", call(("c", "add", {"y": 1, "x": 2.5}, ["a", "b"]), ("a", "add", {"x": 1, "y": 2}, []), ("b", "add", {"x": "one", "y": 2}, ["a"]))),
        (1, 1, "tool", res("a", "3")), (1, 2, "tool", res("a", "again")), (1, 3, "tool", res("zz", "lost")),
        (2, 0, "assistant", call(("p", "add", {"x": 1, "y": 1}, ["q"]), ("q", "add", {"x": 1, "y": 1}, ["p"]), ("r", "none", {}, []))),
    ]
    schema = {"add": {"type": "object", "required": ["x", "y"], "properties": {"x": {"type": "number"}, "y": {"type": "integer", "minimum": 0}}, "additionalProperties": False}}
    got = {r["conv_id"]: r for r in chat.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"), schema).collect()}
    body = json.loads(got[1]["json"])
    assert [c["id"] for c in body["calls"]] == ["a", "b", "c"]
    assert body["calls"][0]["result"] == "3" and body["calls"][1]["errors"] == ["$.x: not number"] and body["orphans"] == [{"content": "lost", "id": "zz"}]
    assert (got[1]["n_unanswered"], got[1]["n_invalid"], got[1]["n_orphans"]) == (2, 1, 1)
    assert got[2]["n_cyclic"] == 2 and [c["id"] for c in json.loads(got[2]["json"])["calls"]] == ["r", "p", "q"]
    for r in got.values():
        assert r["json"] == chat.canonical(json.loads(r["json"]))


MESSAGE = "conv_id long, turn long, role string, text string"


def chats(spark, rows, schema=None):
    return {r["conv_id"]: (r, json.loads(r["json"])) for r in chat.format_chats(spark.createDataFrame(rows, MESSAGE), schema).collect()}


def test_hard_arguments(spark):
    call = lambda args, **kw: json.dumps({"tool_calls": [{"id": "a", "name": "t", "arguments": args, **kw}]})
    deep = "[" * 5000 + "]" * 5000
    rows = [
        (1, 0, "assistant", '{"tool_calls": [{"id": "a", "name": "t", "arguments": "1", "depends_on": [null, "z"]}, null]}'),
        (2, 0, "assistant", '{"tool_calls": [{"id": "a", "name": "t", "arguments": "\\"x\\\\ud800y\\""}]}'),
        (3, 0, "assistant", call(deep)), (4, 0, "assistant", call("1" + "0" * 400)), (5, 0, "assistant", call("[1, 1.0, -0.0, 1e2, 1e-7, 1e400]")),
        (6, 0, "assistant", call('{"b": [1, 1.0, -0.0, 1e2, 1e-7, 0.1, 1e21, 123456789012345678901], "a": "é"}')), (7, 0, "assistant", call("NaN")), (8, 0, "assistant", call('[' * 90 + '1' + ']' * 90)),
    ]
    got = chats(spark, rows, {"t": {"type": ["integer"][0]}})
    assert got[1][1]["calls"][0]["depends_on"] == ["z"] and got[1][0]["n_calls"] == 2
    assert got[2][1]["calls"][0]["arguments"] == "x\ufffdy"
    assert got[3][1]["calls"][0]["errors"] == ["$: too deep"] and got[3][1]["calls"][0]["arguments"] == deep
    assert got[4][0]["n_invalid"] == 0 and got[5][1]["calls"][0]["errors"] == ["$: not JSON"] and got[7][0]["n_invalid"] == 1
    assert '"arguments":{"a":"é","b":[1,1,0,100,1e-7,0.1,1e+21,123456789012345678901]}' in got[6][0]["json"]
    assert got[8][1]["calls"][0]["errors"] == ["$: not integer"]


def test_no_message_is_lost(spark):
    hold = lambda **kw: json.dumps(kw)
    rows = [
        (1, 0, "user", "q"), (1, 1, "assistant", "first"), (1, 2, "assistant", "second"),
        (2, 0, "assistant", "early"), (2, 1, "assistant", "early too"), (2, 2, "user", "q"),
        (3, 0, "user", "one"), (3, 0, "user", "two"), (3, None, "user", None), (3, None, "user", "x"),
        (4, 0, "assistant", hold(content="let me see", tool_calls=[{"name": "t", "arguments": "1"}])), (4, 1, "assistant", hold(content="again", tool_calls=[{"name": "t", "arguments": "2"}])), (4, 2, "assistant", hold(tool_calls=[])),
        (5, 0, "assistant", hold(tool_calls=[{"id": "a", "name": "t", "arguments": "1"}, {"id": "a", "name": "t", "arguments": "2"}])), (5, 1, "tool", hold(tool_call_id="a", content="r1")), (5, 2, "tool", hold(tool_call_id="a", content="r2")),
    ]
    got = chats(spark, rows)
    assert got[1][1]["calls"][0]["result"] == "first" and got[1][1]["calls"][0]["further_results"] == ["second"]
    assert [o["content"] for o in got[2][1]["orphans"]] == ["early", "early too"] and got[2][0]["n_orphans"] == 2
    assert [c["arguments"].get("text") for c in got[3][1]["calls"]] == ["one", "two", None, "x"] and len({c["id"] for c in got[3][1]["calls"]}) == 4
    assert [c["arguments"] for c in got[4][1]["calls"]] == [1, 2] and [m["content"] for m in got[4][1]["messages"]] == ["let me see", "again", None]
    assert got[5][1]["calls"][0]["further_results"] == ["r2"] and [c["arguments"] for c in got[5][1]["repeated_calls"]] == [2]
    text = "".join(r["json"] for r, _ in got.values())
    assert all(t in text for t in ("first", "second", "early too", "let me see", "again", "r1", "r2"))


@HAVE
def test_chats_against_brute_force(spark):
    conv = spark.read.parquet(f"{D}/conversations.parquet")
    by = defaultdict(list)
    for r in conv.collect():
        by[r["conv_id"]].append((r["turn"], r["role"], r["text"]))
    for r in chat.format_chats(conv).collect():
        calls, last = [], None
        for turn, role, text in sorted(by[r["conv_id"]]):
            if role == "assistant":
                if last is None:
                    continue
                if last["result"] is None:
                    last["result"] = text
                else:
                    last.setdefault("further_results", []).append(text)
            else:
                last = {"arguments": {"text": text}, "depends_on": [last["id"]] if last else [], "id": str(turn), "name": role, "result": None}
                calls.append(last)
        assert json.loads(r["json"])["calls"] == calls
