"""The near-copy stage against brute force: pairs around a similarity of 0.8, repeated runs, crowded groups."""

import numpy as np
import pytest

SHARE = 0.8


def shingles(text):
    w = text.lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def kept_by_force(texts):
    """Ids that are the smallest of their component."""
    sets = {i: shingles(t) for i, t in texts}
    ids = sorted(sets)
    low = {i: i for i in ids}

    def root(i):
        while low[i] != i:
            i = low[i]
        return i

    for a in ids:
        for b in ids:
            if b < a and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                low[max(x, y)] = min(x, y)
    return {i for i in ids if root(i) == i}


def stage(spark, texts, **options):
    from series_engine.llm.simhash_bktree import drop_near_copies

    return {r.doc_id for r in drop_near_copies(spark.createDataFrame(texts, "doc_id long, text string"), **options).collect()}


@pytest.fixture(scope="module")
def around():
    """Pairs that share all but a stretch of words at the start, the end or within, similarity 0.70 to 0.90."""
    rng = np.random.RandomState(3)
    word = lambda: "".join(rng.choice(list("abcdefghij"), 5))
    texts = []
    for k in range(120):
        w = [word() for _ in range(int(rng.randint(20, 260)))]
        near = list(w)
        n = max(1, int(len(w) * rng.uniform(0.05, 0.17)))
        at = int(rng.choice([0, len(w) - n, rng.randint(0, len(w) - n + 1)]))
        near[at : at + n] = [word() for _ in range(n)]
        texts += [(1000 - k, " ".join(w)), (2000 + k, " ".join(near))]
    return texts


def test_pairs_around_the_limit(spark, around):
    want = kept_by_force(around)
    assert 130 < len(want) < 230  # both sides of the limit
    assert stage(spark, around) == want


def test_equal_to_the_limit(spark):
    w = [f"w{i}" for i in range(94)]
    exact = [(1, " ".join(w[:84])), (2, " ".join(w[:79] + ["x1"])), (3, " ".join(w[:67]))]  # 80 and 75 of 81; 63 of 80
    at = [(4, " ".join(f"v{i}" for i in range(104))), (5, " ".join(f"v{i}" for i in range(84)))]  # 80 of 100
    texts = exact + at
    assert stage(spark, texts) == kept_by_force(texts) and 5 not in stage(spark, texts)


def test_a_repeated_run_is_no_copy(spark):
    rng = np.random.RandomState(4)
    word = lambda: "".join(rng.choice(list("abcdefghij"), 5))
    run = ["same"] * 900
    texts = [(k, " ".join([word() for _ in range(60)] + run + [word() for _ in range(60)])) for k in range(6)]
    assert stage(spark, texts) == set(range(6)) == kept_by_force(texts)


def test_crowded_groups(spark):
    """A long common line, half of each text own words; and many copies of one text, each a little changed."""
    rng = np.random.RandomState(6)
    word = lambda: "".join(rng.choice(list("abcdefghij"), 5))
    line = [word() for _ in range(60)]
    texts = [(k, " ".join(line + [word() for _ in range(int(rng.randint(0, 40)))])) for k in range(90)]
    base = [word() for _ in range(120)]
    for k in range(90):
        near = list(base)
        for at in rng.randint(0, 120, int(rng.randint(1, 4))):
            near[at] = word()
        texts.append((500 + k, " ".join(near)))
    want = kept_by_force(texts)
    assert stage(spark, texts, crowd=8) == want
    assert stage(spark, texts) == want


def test_candidates_of_crowded_shards(spark):
    """Fingerprints of one shard are linked across its parts, too: chains of steps within the radius, dealt to many parts."""
    from series_engine.llm.simhash_bktree import fingerprint_candidates

    rng = np.random.RandomState(8)
    prints = []
    for c in range(4):  # chains whose bits after the first 20 drift
        bits = rng.randint(0, 2, 256).astype(np.uint8)
        bits[:20] = c % 2
        for k in range(40):
            at = 20 + rng.choice(236, 6, replace=False)
            bits = bits.copy()
            bits[at] ^= 1
            prints.append((bytearray(np.packbits(bits).tobytes()), 100 * c + k))
    x = np.unpackbits(np.array([list(p) for p, _ in prints], np.uint8), axis=1)
    low = {r: r for _, r in prints}

    def root(i):
        while low[i] != i:
            i = low[i]
        return i

    for a, b in zip(*np.nonzero(((x[:, None] != x[None]).sum(axis=2) <= 8) & (x[:, None, 0] == x[None, :, 0]))):
        u, v = root(prints[a][1]), root(prints[b][1])
        low[max(u, v)] = min(u, v)
    want = {i: root(i) for i in low}
    df = spark.createDataFrame(prints, "fp binary, rep long")
    for most in (8, 16, 4096):
        low.update({i: i for i in low})
        for a, b in fingerprint_candidates(df, [np.arange(20)], 8, shard_rows=most).collect():
            u, v = root(a), root(b)
            low[max(u, v)] = min(u, v)
        assert {i: root(i) for i in low} == want
