"""The pipeline's near-duplicates against brute force over all pairs of shingle sets."""

import numpy as np
import pytest

from ruleflow.llm import simhash

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def brute(texts, ids):
    sets = []
    for t in texts:
        w = (t or "").lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    parent = list(range(len(texts)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if 5 * len(a & b) >= 4 * len(a | b):
                parent[root(i)] = root(j)
    least = {}
    for i, k in enumerate(ids):
        least[root(i)] = min(least.get(root(i), k), k)
    return sorted(least.values())


@pytest.mark.parametrize("wanted,slab", [(512, 1 << 16), (8, 1 << 16), (64, 7)])
def test_stage_keeps_one_of_each_group(spark, wanted, slab):
    """One node, many masked nodes, and nodes cut into slabs keep what brute force keeps."""
    import corpus_pipeline

    r = np.random.default_rng(8)
    words = lambda n: [f"w{x}" for x in r.integers(0, 10**6, n)]
    texts, passage = [None, "", "Tiny text", "tiny  TEXT", "tiny text too"], words(30)
    for _ in range(12):
        base = words(int(r.integers(40, 400)))
        texts.append(" ".join(base))
        for share in (0.005, 0.01, 0.02, 0.03, 0.04):  # Jaccard from 0.95 down to 0.65
            at = set(r.choice(len(base), max(1, int(share * len(base))), replace=False).tolist())
            texts.append(" ".join("x" + w if i in at else w for i, w in enumerate(base)))
        texts.append(" ".join(base[: int(0.81 * len(base))]))
        texts.append(" ".join(base[: int(0.77 * len(base))]))
        texts.append(" ".join(passage + words(60)))
    ids = r.permutation(len(texts)).tolist()
    df = spark.createDataFrame([(i, t, None, "s", len(t or "")) for i, t in zip(ids, texts, strict=True)], DOCS)
    kept = simhash.keep_resembling(df, wanted=wanted, slab=slab) if wanted != 512 else corpus_pipeline.stage_near_duplicates(spark, df, "")
    assert kept.columns == df.columns
    got = sorted(x.doc_id for x in kept.collect())
    assert got == brute(texts, ids)
    assert got != sorted(x.doc_id for x in simhash.keep_one(df).collect())


def test_equal_and_null_ids_and_no_rows(spark):
    import corpus_pipeline

    rows = [(None, "a b", None, None, 3), (None, "c d", None, None, 3), (None, "c d", None, None, 3), (4, "A  b", None, None, 4), (4, "e f", None, None, 3)]
    df = spark.createDataFrame(rows, DOCS)
    got = corpus_pipeline.stage_near_duplicates(spark, df, "").collect()
    assert sorted((x.doc_id or -1, x.text) for x in got) == [(-1, "c d"), (4, "A  b"), (4, "e f")]
    assert corpus_pipeline.stage_near_duplicates(spark, df.limit(0), "").count() == 0


def test_fingerprints_at_the_bound_are_within_reach():
    """Sets that share 0.8 of their union differ in at most REACH bits, but for a few small ones."""
    r = np.random.default_rng(5)
    for n, most in ((9, 0.03), (18, 0.01), (90, 0.002), (900, 0.002)):
        far, tries = 0, 400
        for _ in range(tries):
            pool = np.unique(r.integers(0, 1 << 63, 2 * n, dtype=np.uint64))
            shared = 8 * n // 9
            a, b = np.sort(pool[:n]), np.sort(np.concatenate([pool[:shared], pool[n : 2 * n - shared]]))
            far += np.bitwise_count(simhash.set_fingerprint(a) ^ simhash.set_fingerprint(b)).sum() > simhash.REACH
        assert far / tries <= most


@pytest.mark.parametrize("n", [1 << 14, 1 << 18, 1 << 24])
def test_upper_nodes_hold_pairs_at_the_bound(n):
    bits = 64 * simhash.LANES
    masks = simhash.drawn_masks(n)
    places = [[b for b in range(bits) if m[b // 64] >> (b % 64) & 1] for m in masks]
    assert all(len(p) == len(places[0]) and n >> len(p) <= simhash.WANTED for p in places)
    r = np.random.default_rng(1)
    apart = r.random((4000, bits)) < simhash.APART
    met = np.zeros(4000, bool)
    for p in places:
        met |= ~apart[:, p].any(axis=1)
    assert met.mean() >= 0.99


def test_members_are_dropped_only_beyond_reach():
    """Pairs from the pruned search, in either of its two ways, are those of a plain comparison."""
    r = np.random.default_rng(2)
    centres = r.integers(0, 1 << 63, (6, simhash.LANES), dtype=np.uint64) * np.uint64(2)
    for spread in (60, 2000):
        fps = centres[r.integers(0, 6, 300)].copy()
        for _ in range(spread):
            fps[np.arange(300), r.integers(0, simhash.LANES, 300)] ^= np.uint64(1) << r.integers(0, 64, 300).astype(np.uint64)
        order = np.argsort(simhash.gray_rank(fps[:, 0]), kind="stable")
        ids, sizes, labels, fps = r.permutation(300)[order], r.integers(80, 110, 300), r.integers(0, 40, 300), fps[order]
        asks = labels != 3
        got = {tuple(sorted(p)) for a, b in simhash._Members(ids, sizes, labels, fps, asks).near(ids[asks], sizes[asks], labels[asks], fps[asks], np.empty((0, simhash.LANES), np.uint64)) for p in zip(a.tolist(), b.tolist(), strict=True)}
        want = {tuple(sorted((int(ids[i]), int(ids[j])))) for i in range(300) for j in range(i) if labels[i] != labels[j] and 4 * max(sizes[i], sizes[j]) <= 5 * min(sizes[i], sizes[j]) and np.bitwise_count(fps[i] ^ fps[j]).sum() <= simhash.REACH and np.bitwise_count(fps[i, : simhash.FIRST] ^ fps[j, : simhash.FIRST]).sum() <= simhash.FIRST_REACH}
        assert got == want and (spread == 2000 or len(got) > 100)


def test_a_round_deals_few_patterns(spark, monkeypatch):
    """Every pattern is dealt, a bounded number at once, and each round's rows are gone before the next: disk does not grow with the patterns."""
    for n in (1 << 14, 1 << 22, 1 << 30):
        masks = simhash.drawn_masks(n)
        own = simhash.rounds(masks)
        assert [k for part in own for k in part] == list(range(len(masks)))
        held = sum(x.bit_count() for x in masks[0])
        assert all(len(part) <= simhash.ROUND and (len(part) == 1 or len(part) << held <= simhash.FEW) for part in own)
    dealt, under = [], simhash._under
    monkeypatch.setattr(simhash, "_under", lambda prints, masks, own, *more: dealt.append(len(own)) or under(prints, masks, own, *more))
    r = np.random.default_rng(4)
    texts = [" ".join(f"w{x}" for x in r.integers(0, 10**6, 60)) for _ in range(60)]
    df = spark.createDataFrame([(i, t + more, None, "s", len(t)) for i, (t, more) in enumerate((t, more) for t in texts for more in ("", " end"))], DOCS)
    assert sorted(x.doc_id for x in simhash.keep_resembling(df, wanted=8).collect()) == list(range(0, 120, 2))
    assert max(dealt) <= simhash.ROUND < sum(dealt)
