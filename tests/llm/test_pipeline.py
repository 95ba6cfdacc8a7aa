"""The whole pipeline against a brute-force version of every stage."""

import hashlib
import os
import random
from collections import defaultdict

import pytest

import corpus_pipeline
from subgraph_watch.llm import bpe, mixing, near_dedup, quality

from .test_methods import naive_merge, naive_probability, naive_runs, seats_by_quotients

pytestmark = pytest.mark.skipif(not os.path.exists(bpe.DEFAULT_TOKENIZER), reason="no vocabulary")


def corpus():
    rng = random.Random(77)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(3, 8)))
    line = lambda n: " ".join(word() for _ in range(n - 1)) + f" {word()}."
    passages = [[line(14) for _ in range(4)] for _ in range(3)]
    rows, labels = [], []
    for k in range(70):
        lines = [line(rng.randint(6, 15)) for _ in range(rng.randint(15, 40))]
        if k % 4 == 0:
            at = rng.randint(0, len(lines))
            lines[at:at] = passages[k % 3]
        rows.append((k, "\n".join(lines), f"src{k % 3}"))
    for k in range(12):  # copies with an edit every 30 words or less: near copies without a common run
        at = iter(range(10**6))
        rows.append((100 + k, "\n".join(" ".join(word() if next(at) % 25 == 3 else w for w in x.split()) for x in rows[5 * k + 1][1].split("\n")), f"src{k % 3}"))
    rows += [(200 + k, rows[7 * k][1], "src1") for k in range(4)]
    rows += [(300 + k, " ".join(rng.choice(["!!!", "###", "$$$", "@@", "%%"]) + str(rng.randrange(10**6)) for _ in range(80)), "src2") for k in range(25)]
    for d, *_ in rows:
        if d % 2 == 0:
            labels.append((d, int(d < 300), 0))
    return rows, labels


def brute_force(rows, model, ranks):
    text = {d: t for d, t, _ in rows if naive_probability(model, t) >= quality.THRESHOLD}
    source = {d: s for d, _, s in rows}
    left = naive_runs(text, 40)
    cleaned = {}
    for d, t in text.items():  # repeats are whole lines here
        words, out = list(left[d]), []
        for x in t.split("\n"):
            own = x.split()
            if words[: len(own)] == own:
                out.append(x)
                words = words[len(own) :]
        assert not words
        if out:
            cleaned[d] = "\n".join(out)
    grams = {d: {tuple(w[k : k + 3]) for k in range(max(1, len(w) - 2))} for d, w in ((d, t.split()) for d, t in cleaned.items())}
    root = {d: d for d in cleaned}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sorted(cleaned):
        for b in sorted(cleaned):
            if a < b and len(grams[a] & grams[b]) >= 0.5 * len(grams[a] | grams[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    single = [d for d in cleaned if root[d] == d]
    size = {d: len(cleaned[d].split()) for d in single}
    total = defaultdict(int)
    for d in single:
        total[source[d]] += size[d]
    quota = seats_by_quotients({s: n**mixing.TEMPER for s, n in total.items()}, {s: max(1, -(-n // mixing.BLOCK_TOKENS)) for s, n in total.items()}, mixing.PERCENT)
    before, mixed = defaultdict(int), []
    for d in sorted(single, key=lambda d: (hashlib.md5(f"{mixing.SEED}:{d}".encode()).hexdigest(), d)):
        if before[source[d]] // mixing.BLOCK_TOKENS < quota[source[d]]:
            mixed.append(d)
        before[source[d]] += size[d]
    memo = bpe.Memo(lambda piece: [ranks[x] for x in naive_merge(piece.encode(), ranks)])
    counts = [len(rows), len(text), len(cleaned), len(single), len(mixed)]
    return {d: [i for piece in bpe.pattern().findall(cleaned[d]) for i in memo[piece]] for d in mixed}, counts


def test_pipeline_against_brute_force(spark, tmp_path):
    rows, labels = corpus()
    d = str(tmp_path)
    docs = spark.createDataFrame([(i, t, "en", s, len(t)) for i, t, s in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    model = quality.train(docs, spark.read.parquet(f"{d}/labels.parquet"))
    want, counts = brute_force(rows, model, bpe.read_ranks())
    assert all(a > b for a, b in zip(counts, counts[1:])), counts  # each stage has something to do
    got = corpus_pipeline.run(spark, d).collect()
    assert {r["doc_id"]: r["token_ids"] for r in got} == want and all(r["round_trip"] for r in got)
    assert near_dedup.SIMILARITY < 0.5
