"""SimHash near-duplicates found with BK-trees.

A document's fingerprint has a bit set where over half of its word-shingle hashes have it. Distinct
fingerprints are dealt to shards by exact agreement on chosen bits. Each shard is a BK-tree whose children
are keyed by the integer Hamming distance to the parent, and queries follow only edges within the radius.
Crowded shards are cut into parts of bounded size; the fingerprints of one part query the later parts'
trees. Trees reach the tasks by the shuffle, never through the driver (all fingerprints may not pass there), and a shard returns one edge per
fingerprint at most (to its root there), never its pairs.

``pieces_of`` (small radius): the word is cut in ``radius + 1`` pieces of which one must agree, so no pair is lost;
how many of a piece's bits deal the shards follows the number of fingerprints. ``sampled_routes`` (large radius): random bit samples, a pair at ``d`` of ``b`` bits is found by
one of ``n`` routes of ``s`` bits with probability ``1 - (1 - (1 - d/b)^s)^n``.

``drop_near_copies`` is exact: an edge is a pair whose sets of distinct shingles have a Jaccard similarity of
``share`` or more, counted on the sets. Sampled routes give candidates first. All other pairs come from prefixes: under
one order of all shingles, similar sets share one of the first ``m - ceil(share * m) + 1`` of their ``m`` members.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, discard, local_roots, materialize, sliced

LEAF = 16


def shingle_hashes(text: bytes, width: int = 3) -> np.ndarray:
    """XXH64 (seed 42) of the shingles of ``width`` lower-cased (A-Z) words, repeats included."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    digest, join = xxhash.xxh64_intdigest, b" ".join
    if len(words) <= width:
        return np.array([digest(join(words), 42)], np.uint64)
    return np.array([digest(join(t), 42) for t in zip(*(words[i:] for i in range(width)))], np.uint64)


def _mixed(h: np.ndarray, k: int) -> np.ndarray:
    """Further 64 bits of a hash; the hash itself for ``k = 0``."""
    if not k:
        return h
    z = h + np.uint64(0x9E3779B97F4A7C15 * k & (2**64 - 1))
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        z = (z ^ (z >> np.uint64(shift))) * np.uint64(factor)
    return z ^ (z >> np.uint64(31))


def fingerprint(text: bytes, width: int = 3, words: int = 1) -> bytes:
    """``8 * words`` bytes, highest bit first; zero for a text without words."""
    return fingerprint_of(shingle_hashes(text, width), words)


def fingerprint_of(h: np.ndarray, words: int = 1) -> bytes:
    ones = np.zeros(64 * words, np.int64)
    for at in range(0, len(h), 255 * 64):
        part = h[at : at + 255 * 64]
        part = np.stack([_mixed(part, k) for k in range(words)], axis=1).astype(">u8").view(np.uint8)
        for lo in range(0, len(part), 255):  # sums of 255 bits fit a byte
            ones += np.unpackbits(part[lo : lo + 255], axis=1).sum(axis=0, dtype=np.uint8)
    return np.packbits(ones * 2 > len(h)).tobytes() if len(h) else bytes(8 * words)


def _fingerprints(width: int, words: int):
    def kernel(batches):
        for batch in sliced(batches):
            prints = [fingerprint(t or b"", width, words) for t in batch.column("text").to_pylist()]
            yield pa.record_batch([batch.column("doc_id"), pa.array(prints, pa.binary())], names=["doc_id", "fp"])

    return kernel


def exact_routes(bits: int, radius: int) -> list[np.ndarray]:
    pieces = np.array_split(np.arange(bits), max(2, 2 * radius))
    return [np.concatenate(x) for x in combinations(pieces, len(pieces) - radius)]


def sampled_routes(bits: int, sample: int, routes: int, seed: int = 7) -> list[np.ndarray]:
    rng = np.random.RandomState(seed)
    return [np.sort(rng.choice(bits, sample, replace=False)) for _ in range(routes)]


def _words(prints: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(prints), ">u8").reshape(len(prints), -1).astype(np.uint64)


def _routed(routes: list[np.ndarray], with_prints: bool):
    names = ["route", "band"] + (["fp", "rep"] if with_prints else [])

    def kernel(batches):
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            bits = np.unpackbits(np.frombuffer(b"".join(batch.column("fp").to_pylist()), np.uint8).reshape(n, -1), axis=1)
            for route, chosen in enumerate(routes):
                key = np.zeros((n, 8), np.uint8)
                packed = np.packbits(bits[:, chosen], axis=1)
                key[:, : packed.shape[1]] = packed
                cols = [pa.array(np.full(n, route, np.int32)), pa.array(key.view(np.int64).ravel())]
                yield pa.record_batch(cols + ([batch.column("fp"), batch.column("rep")] if with_prints else []), names=names)

    return kernel


def distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b).sum(axis=-1, dtype=np.int32)


class BkTree:
    """Metric tree over fingerprints; children keyed by their Hamming distance to the parent.

    Subtrees of up to ``LEAF`` values stay lists. Queries go down the tree in batches.
    """

    def __init__(self, values: np.ndarray, at: np.ndarray | None = None) -> None:
        self.values = values
        self.at = np.arange(len(values)) if at is None else at
        self.children: list[tuple[int, BkTree]] = []
        if len(self.at) > LEAF:
            rest = self.at[1:]
            d = distances(values[rest], values[self.at[0]])
            if d.max() > d.min():
                self.children = [(int(e), BkTree(values, rest[d == e])) for e in np.unique(d)]

    def within(self, queries: np.ndarray, radius: int, rows: np.ndarray | None = None):
        """Yields arrays ``(query row, value position)`` of pairs at a distance of ``radius`` or less."""
        rows = np.arange(len(queries)) if rows is None else rows
        if not len(rows) or not len(self.at):
            return
        if not self.children:
            for lo in range(0, len(self.at), LEAF):
                at = self.at[lo : lo + LEAF]
                i, j = np.nonzero(distances(queries[rows][:, None], self.values[at][None]) <= radius)
                yield rows[i], at[j]
            return
        d = distances(queries[rows], self.values[self.at[0]])
        hit = rows[d <= radius]
        yield hit, np.full(len(hit), self.at[0])
        for edge, child in self.children:
            yield from child.within(queries, radius, rows[np.abs(d - edge) <= radius])


def search_shard(values: np.ndarray, node: np.ndarray, asks: np.ndarray, radius: int) -> np.ndarray:
    """Local root of every value when each of ``asks`` is linked to the ``node`` values within the radius."""
    nodes, queries = np.flatnonzero(node), np.flatnonzero(asks)
    root = np.arange(len(values))
    for i, j in BkTree(values[nodes]).within(values[queries], radius):
        i, j = queries[i], nodes[j]
        new = root[i] != root[j]
        if new.any():
            own = np.flatnonzero(root != np.arange(len(root)))
            root = local_roots(len(values), np.concatenate([own, i[new]]), np.concatenate([root[own], j[new]]))
    return root


def _search(radius: int, most: int | None = None):
    """``most``: larger shards are not searched but named, by a row ``route, band, rows``; other rows have a null route then."""

    names = ["route", "band", "p", "q"]

    def edges(t: pa.Table, starts: np.ndarray, ends: np.ndarray):
        reps = t.column("rep").to_numpy()
        values = _words(t.column("fp").to_pylist())
        own, p, q = (t.column(c).to_numpy() for c in ("own", "p", "q"))
        a, b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        sizes = ends - starts
        for n in np.unique(sizes[sizes <= 8]):  # shards smaller than a leaf, all of one size at once
            at = starts[sizes == n]
            for i in range(n):
                for j in range(i):
                    ok = distances(values[at + i], values[at + j]) <= radius
                    a.append(reps[at[ok] + i])
                    b.append(reps[at[ok] + j])
        crowded = sizes > (most or np.inf)
        for lo, hi in zip(starts[(sizes > 8) & ~crowded], ends[(sizes > 8) & ~crowded]):
            root = search_shard(values[lo:hi], own[lo:hi] == q[lo:hi], own[lo:hi] == p[lo:hi], radius)
            moved = np.flatnonzero(root != np.arange(hi - lo))
            a.append(reps[lo + moved])
            b.append(reps[lo + root[moved]])
        if most is None:
            return pa.record_batch([np.concatenate(a), np.concatenate(b)], names=["a", "b"])
        at = pa.array(starts[crowded], pa.int64())
        route = pa.concat_arrays([pa.nulls(sum(map(len, a)), pa.int32()), t.column("route").combine_chunks().take(at)])
        return pa.record_batch([route, np.concatenate([*a, t.column("band").to_numpy()[starts[crowded]]]), np.concatenate([*b, sizes[crowded]])], names=["route", "a", "b"])

    def kernel(batches):
        """Rows arrive sorted by shard; a batch and the shard it breaks off are held at a time."""
        held = None
        for batch in batches:
            t = pa.Table.from_batches([batch])
            t = t if held is None else pa.concat_tables([held, t]).combine_chunks()
            key = np.stack([t.column(c).to_numpy() for c in names], axis=1)
            cuts = np.concatenate([[0], np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1]) if len(key) else np.zeros(0, int)
            if len(cuts) > 1:
                yield edges(t, cuts[:-1], cuts[1:])
            held = t.slice(cuts[-1]) if len(cuts) else t
        if held is not None and held.num_rows:
            yield edges(held, np.array([0]), np.array([held.num_rows]))

    return kernel


def pieces_of(bits: int, radius: int) -> list[np.ndarray]:
    """``radius + 1`` pieces of the word: within ``radius`` differing bits, at least one piece is the same."""
    return np.array_split(np.arange(bits), radius + 1)


def shard_links(prints: DataFrame, pieces: list[np.ndarray], radius: int, shard_rows: int = 4096) -> DataFrame:
    """Distinct ``prints(fp, rep)`` -> ``(a, b)`` edges between reps that span the links of up to ``radius`` bits.

    Each piece deals the fingerprints to shards by its first bits, as many as give shards of about ``shard_rows`` in this
    table; a shard is one BK-tree that its own fingerprints query. A shard with over four times as many is dealt by the
    whole piece instead, and what is still larger than ``shard_rows`` then is cut in parts, each part's tree queried by all parts.
    """
    few = max(0, (prints.count() // shard_rows).bit_length())
    short = [p[: min(few, len(p))] for p in pieces]
    names = "route int, band long, fp binary, rep long"
    crowded = prints.select("fp").mapInArrow(_routed(short, False), "route int, band long").groupBy("route", "band").count().where(F.col("count") > 4 * shard_rows).select("route", "band")
    crowded = materialize(crowded, "crowded-shards")
    rows = prints.mapInArrow(_routed(short, True), names)
    order = ["route", "band", "p", "q"]
    plain = rows.join(crowded, ["route", "band"], "left_anti").select("route", "band", *[F.lit(0).alias(c) for c in ("p", "q", "own")], "fp", "rep")
    links = plain.repartition(*order[:2]).sortWithinPartitions(*order, "fp").mapInArrow(_search(radius), "a long, b long")
    if crowded.isEmpty():
        return links
    again = rows.join(crowded, ["route", "band"], "left_semi").select("fp", "rep").distinct()
    return links.union(fingerprint_links(again, pieces, radius, shard_rows))


def fingerprint_links(prints: DataFrame, routes: list[np.ndarray], radius: int, shard_rows: int = 1024) -> DataFrame:
    """Distinct ``prints(fp, rep)`` -> ``(a, b)`` edges between reps that span the links of up to ``radius`` bits."""
    crowd = (
        prints.select("fp").mapInArrow(_routed(routes, False), "route int, band long")
        .groupBy("route", "band").count().where("count > 1")
        .select("route", "band", F.ceil(F.col("count") / shard_rows).cast("int").alias("shards"))
    )
    return _in_parts(prints, routes, radius, crowd)


def _in_parts(prints: DataFrame, routes: list[np.ndarray], radius: int, crowd: DataFrame) -> DataFrame:
    """Edges of the shards ``crowd(route, band, shards)``, each cut in so many parts of which every two meet."""
    shards = (
        prints.mapInArrow(_routed(routes, True), "route int, band long, fp binary, rep long")
        .join(crowd, ["route", "band"])
        .withColumn("own", F.expr("pmod(xxhash64(fp), shards)").cast("int"))
        .withColumn("pair", F.explode(F.expr("transform(sequence(0, shards - 1), q -> struct(least(own, q) as p, greatest(own, q) as q))")))
        .select("route", "band", "pair.*", "own", "fp", "rep")
    )
    order = ["route", "band", "p", "q"]
    return shards.repartition(*order).sortWithinPartitions(*order).mapInArrow(_search(radius), "a long, b long")


def simhash_groups(docs: DataFrame, width: int = 3, radius: int = 2, words: int = 1, shard_rows: int = 4096) -> DataFrame:
    """``docs(doc_id, text)`` -> ``doc_id, fingerprint, component_id``, one row per input row.

    A null or empty text, or one of white space only, has fingerprint zero and links like any other; a text
    with fewer words than ``width`` is one shingle. Equal fingerprints (repeated rows among them) are one class
    whose id is the smallest ``doc_id``; rows without one link like others, and a class of only such rows has a null id. Other columns are ignored; an empty table gives an empty result.
    """
    prints = materialize(
        docs.select("doc_id", F.coalesce("text", F.lit("")).cast("binary").alias("text")).mapInArrow(_fingerprints(width, words), "doc_id long, fp binary"),
        "fingerprints",
    )
    distinct = materialize(prints.groupBy("fp").agg(F.coalesce(F.min("doc_id"), F.lit(1 << 62) + F.shiftrightunsigned(F.xxhash64("fp"), 2)).alias("rep")), "fingerprint-classes")
    parts = components(shard_links(distinct, pieces_of(64 * words, radius), radius, shard_rows))
    label = distinct.join(parts.withColumnRenamed("node", "rep"), "rep", "left").select("fp", F.coalesce("component", "rep").alias("component_id")).withColumn("component_id", F.when(F.col("component_id") < 1 << 62, F.col("component_id")))
    return prints.join(label, "fp").select("doc_id", F.lower(F.hex("fp")).alias("fingerprint"), "component_id")


def fingerprint_candidates(prints: DataFrame, routes: list[np.ndarray], radius: int, shard_rows: int = 4096) -> DataFrame:
    """As ``fingerprint_links``; shards of up to ``shard_rows`` are searched in one shuffle, which names the larger ones for a second."""
    order = ["route", "band"]
    rows = prints.mapInArrow(_routed(routes, True), "route int, band long, fp binary, rep long").repartition(*order).sortWithinPartitions(*order, "fp")
    found = rows.select(*order, *[F.lit(0).alias(c) for c in ("p", "q", "own")], "fp", "rep").mapInArrow(_search(radius, shard_rows), "route int, a long, b long")
    found = materialize(found, "fingerprint-candidates")
    links = found.where("route is null").select("a", "b")
    crowd = found.where("route is not null").select("route", F.col("a").alias("band"), F.ceil(F.col("b") / shard_rows).cast("int").alias("shards"))
    return links if crowd.isEmpty() else links.union(_in_parts(prints, routes, radius, crowd))


def shingle_set(text: bytes, width: int) -> np.ndarray:
    """The distinct shingle hashes, ascending."""
    return np.unique(shingle_hashes(text, width))


def set_prefix(h: np.ndarray, common: np.ndarray, rank: np.ndarray, share: tuple[int, int]) -> np.ndarray:
    """The first ``m - ceil(share * m) + 1`` of ``m`` distinct hashes: by hash, the ``common`` ones last and by ``rank``."""
    need = len(h) + (-len(h) * share[0]) // share[1] + 1
    if not len(common):
        return h[:need]
    at = np.minimum(np.searchsorted(common, h), len(common) - 1)
    is_common = common[at] == h
    rare = h[~is_common]
    if len(rare) >= need:
        return rare[:need]
    rest = at[is_common]
    return np.concatenate([rare, common[rest[np.argsort(rank[rest])]][: need - len(rare)]])


def common_shingles(texts: DataFrame, width: int, sample: int = 20_000, least: int = 4, most: int = 250_000) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that ``least`` or more of about ``sample`` distinct texts hold, ascending, and their ranks from rare to common.

    They only order the shingles. Any order finds the same pairs; a good one keeps groups small.
    """

    def kernel(batches):
        for batch in sliced(batches):
            sets = [shingle_set(t, width) for t in batch.column("text").to_pylist()]
            keys = [xxhash.xxh3_128_digest(h.tobytes()) for h in sets]
            yield pa.record_batch([pa.array(keys, pa.binary()), pa.array([h.view(np.int64) for h in sets], pa.list_(pa.int64()))], names=["key", "shingles"])

    every = max(1, texts.count() // sample)
    some = texts.where(F.expr(f"pmod(xxhash64(doc_id), {every}) = 0")).mapInArrow(kernel, "key binary, shingles array<long>")
    counts = some.dropDuplicates(["key"]).select(F.explode("shingles").alias("s")).groupBy("s").count().where(F.col("count") >= least)
    found = counts.orderBy(F.desc("count"), "s").limit(most).toArrow()
    common = found.column("s").to_numpy().view(np.uint64)
    order = np.argsort(common)
    return common[order], len(common) - order


def parity_sketch(h: np.ndarray, most: int = 1 << 16) -> bytes:
    """Parity of the members that fall on each bit; about two bits a member, a power of two of them.

    Two sketches, folded to one width, differ in no more bits than there are members of only one of the sets.
    """
    bits = min(most, max(256, 1 << (2 * max(1, len(h)) - 1).bit_length()))
    return np.packbits(np.bincount((h & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1 == 1).tobytes()


def _fold(x: np.ndarray, width: int) -> np.ndarray:
    """Sketches in bytes, folded to ``width`` of them."""
    return np.bitwise_xor.reduce(x.reshape(len(x), -1, width), axis=1)


def sketches_allow(batch: pa.RecordBatch, share: tuple[int, int]) -> np.ndarray:
    """Whether the sets of a pair can be similar by their sizes ``n, m`` and sketches ``x, y``; never false for pairs that are."""
    n, m = batch.column("n").to_numpy().astype(np.int64), batch.column("m").to_numpy().astype(np.int64)
    ok = np.minimum(n, m) * share[1] >= np.maximum(n, m) * share[0]
    x, y = batch.column("x"), batch.column("y")
    wx, wy = pc.binary_length(x).to_numpy(), pc.binary_length(y).to_numpy()
    for a, b in {(int(a), int(b)) for a, b in zip(wx[ok], wy[ok])}:
        at = np.flatnonzero(ok & (wx == a) & (wy == b))
        for lo in range(0, len(at), 4096):
            some = at[lo : lo + 4096]
            left, right = (np.frombuffer(b"".join(c.take(pa.array(some)).to_pylist()), np.uint8).reshape(len(some), -1) for c in (x, y))
            width = min(a, b)
            apart = np.bitwise_count(_fold(left, width) ^ _fold(right, width)).sum(axis=1, dtype=np.int64)
            ok[some] = apart * (share[0] + share[1]) <= (n[some] + m[some]) * (share[1] - share[0])
    return ok


def possible_pairs(pairs: DataFrame, own: DataFrame, share: tuple[int, int]) -> DataFrame:
    """The ``pairs(a, b)`` that sizes and sketches don't rule out."""

    def kernel(batches):
        for batch in batches:
            if batch.num_rows:
                yield pa.record_batch([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(sketches_allow(batch, share)))

    with_b = pairs.join(own.select(F.col("rep").alias("b"), F.col("size").alias("m"), F.col("sketch").alias("y")), "b")
    both = with_b.join(own.select(F.col("rep").alias("a"), F.col("size").alias("n"), F.col("sketch").alias("x")), "a")
    return both.select("a", "b", "n", "m", "x", "y").mapInArrow(kernel, "a long, b long")


def _profiles(width: int, words: int, common: np.ndarray, rank: np.ndarray, share: tuple[int, int]):
    def kernel(batches):
        for batch in sliced(batches):
            sets = [shingle_set(t, width) for t in batch.column("text").to_pylist()]
            keys = [xxhash.xxh3_128_digest(h.tobytes()) for h in sets]
            prefixes = [set_prefix(h, common, rank, share).view(np.int64) for h in sets]
            cols = [pa.array(keys, pa.binary()), pa.array([len(h) for h in sets], pa.int32()), pa.array([fingerprint_of(h, words) for h in sets], pa.binary()), pa.array([parity_sketch(h) for h in sets], pa.binary()), pa.array(prefixes, pa.list_(pa.int64()))]
            yield pa.record_batch([batch.column("doc_id"), *cols], names=["doc_id", "key", "size", "fp", "sketch", "prefix"])

    return kernel


def _grouped(pairs_of):
    """Kernel over rows sorted by ``token``: ``pairs_of(table, starts, ends)`` on whole groups."""

    def kernel(batches):
        held: list[pa.Table] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            t = pa.Table.from_batches([batch])
            token = t.column("token").to_numpy()
            cuts = np.flatnonzero(token[1:] != token[:-1]) + 1
            if held and held[-1].column("token")[0].as_py() != token[0]:
                cuts = np.concatenate([[0], cuts])
            if not len(cuts):
                held.append(t)
                continue
            whole = pa.concat_tables([*held, t.slice(0, cuts[-1])]).combine_chunks()
            held = [t.slice(cuts[-1])]
            token = whole.column("token").to_numpy()
            edges = np.flatnonzero(token[1:] != token[:-1]) + 1
            yield from pairs_of(whole, np.concatenate([[0], edges]), np.concatenate([edges, [len(token)]]))
        if held:
            last = pa.concat_tables(held).combine_chunks()
            yield from pairs_of(last, np.array([0]), np.array([last.num_rows]))

    return kernel


def _may_match(x: tuple[np.ndarray, np.ndarray], y: tuple[np.ndarray, np.ndarray], share: tuple[int, int]) -> np.ndarray:
    """Whether sets of ``(size, position of the token)`` can be similar when the token is the first that they share."""
    most = np.minimum(x[0] - x[1], y[0] - y[1]).astype(np.int64)
    return most * (share[0] + share[1]) >= (x[0].astype(np.int64) + y[0]) * share[0]


def _prefix_pairs(share: tuple[int, int], crowd: int):
    """All pairs of groups of up to ``crowd`` rows (null token). Of larger ones the pairs with the first row, and the
    rows themselves (``b`` is the size) for a second look."""

    def pairs_of(t: pa.Table, starts: np.ndarray, ends: np.ndarray):
        rep, size, pos, token = (t.column(c).to_numpy() for c in ("rep", "size", "pos", "token"))
        sizes = ends - starts
        left, right = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for n in np.unique(sizes[(sizes > 1) & (sizes <= crowd)]):
            at = starts[sizes == n]
            i, j = np.tril_indices(n, -1)
            left.append((at[:, None] + i).ravel())
            right.append((at[:, None] + j).ravel())
        crowded = [np.zeros(0, np.int64)]
        for lo, hi in zip(starts[sizes > crowd], ends[sizes > crowd]):
            left.append(np.arange(lo + 1, hi))
            right.append(np.full(hi - lo - 1, lo))
            crowded.append(np.arange(lo, hi))
        x, y, c = np.concatenate(left), np.concatenate(right), np.concatenate(crowded)
        ok = _may_match((size[x], pos[x]), (size[y], pos[y]), share) & (rep[x] != rep[y])
        pairs = np.unique(np.stack([rep[x[ok]], rep[y[ok]]], axis=1), axis=0)
        tokens = pa.concat_arrays([pa.nulls(len(pairs), pa.int64()), pa.array(token[c])])
        cols = [np.concatenate([pairs[:, 0], rep[c]]), np.concatenate([pairs[:, 1], size[c]]), np.concatenate([np.zeros(len(pairs), np.int32), pos[c]])]
        yield pa.record_batch([tokens, *map(pa.array, cols)], names=["token", "a", "b", "pos"])

    return _grouped(pairs_of)


def _crossing_pairs(share: tuple[int, int], block: int = 1024):
    """Pairs of a crowded group that are not yet in one component."""

    def pairs_of(t: pa.Table, starts: np.ndarray, ends: np.ndarray):
        rep, size, pos, part = (t.column(c).to_numpy() for c in ("rep", "size", "pos", "part"))
        for lo, hi in zip(starts, ends):
            for at in range(lo, hi, block):
                a = slice(at, min(at + block, hi))
                for other in range(lo, at + 1, block):
                    b = slice(other, min(other + block, hi))
                    ok = _may_match((size[a, None], pos[a, None]), (size[b], pos[b]), share) & (part[a, None] != part[b])
                    i, j = np.nonzero(ok)
                    x, y = rep[a][i], rep[b][j]
                    pairs = np.unique(np.stack([np.maximum(x, y), np.minimum(x, y)], axis=1), axis=0)
                    yield pa.record_batch([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["a", "b"])

    return _grouped(pairs_of)


def jaccard_edges(pairs: DataFrame, classes: DataFrame, texts: DataFrame, width: int, share: tuple[int, int]) -> DataFrame:
    """The ``pairs(a, b)`` of class representatives whose sets have a Jaccard similarity of ``share`` or more."""

    def sets_of(batches):
        for batch in sliced(batches):
            sets = [shingle_set(t, width) for t in batch.column("text").to_pylist()]
            keep = [i for i, (h, k) in enumerate(zip(sets, batch.column("key").to_pylist())) if xxhash.xxh3_128_digest(h.tobytes()) == k]
            yield pa.record_batch([batch.column("rep").take(pa.array(keep, pa.int64())), pa.array([sets[i].view(np.int64) for i in keep], pa.list_(pa.int64()))], names=["rep", "s"])

    def verify(batches):
        for batch in sliced(batches):
            x, y = batch.column("x"), batch.column("y")
            xo, yo, xv, yv = x.offsets.to_numpy(), y.offsets.to_numpy(), x.values.to_numpy(), y.values.to_numpy()
            ok = np.zeros(batch.num_rows, bool)
            for r in range(batch.num_rows):
                n, m = xo[r + 1] - xo[r], yo[r + 1] - yo[r]
                both = np.concatenate([xv[xo[r] : xo[r + 1]], yv[yo[r] : yo[r + 1]]])
                both.sort(kind="stable")  # two ascending runs
                same = int((both[1:] == both[:-1]).sum())
                ok[r] = same * share[1] >= (n + m - same) * share[0]
            yield pa.record_batch([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(ok))

    ids = pairs.select(F.col("a").alias("rep")).union(pairs.select("b")).distinct()
    wanted = materialize(classes.join(ids, "rep").select("rep", "key"), "wanted")  # written, so that its size is known and a small one is broadcast
    sets = materialize(texts.join(wanted, F.col("doc_id") == F.col("rep")).select("rep", "key", "text").mapInArrow(sets_of, "rep long, s array<long>"), "shingle-sets")
    both = pairs.join(sets.select(F.col("rep").alias("b"), F.col("s").alias("y")), "b").join(sets.select(F.col("rep").alias("a"), F.col("s").alias("x")), "a")
    return materialize(both.select("a", "b", "x", "y").mapInArrow(verify, "a long, b long"), "near-copy-edges")


def near_copy_groups(docs: DataFrame, width: int = 5, words: int = 4, radius: int = 58, sample: int = 20, routes: int = 32, share: tuple[int, int] = (4, 5), crowd: int = 64) -> DataFrame:
    """``docs(doc_id, text)`` of texts with words -> ``doc_id, component_id``: components of all pairs of Jaccard similarity ``share`` or more.

    Equal sets are one class. The candidates of the BK-trees are verified first, then those of the prefixes; of a
    crowded prefix group only pairs that no edge has joined yet are left to verify.
    """
    texts = docs.select("doc_id", F.col("text").cast("binary").alias("text"))
    common, rank = common_shingles(texts, width)
    profiles = materialize(texts.mapInArrow(_profiles(width, words, common, rank, share), "doc_id long, key binary, size int, fp binary, sketch binary, prefix array<long>"), "profiles")
    keys = materialize(profiles.select("doc_id", "key"), "set-keys")
    classes = materialize(keys.groupBy("key").agg(F.min("doc_id").alias("rep")), "set-classes")
    # documents of one set and one id are one row, the columns of equal sets are equal
    own = profiles.join(classes.select("key", F.col("rep").alias("doc_id")), ["doc_id", "key"], "left_semi").withColumnRenamed("doc_id", "rep")
    own = materialize(own.select("rep", "size", "fp", "sketch", "prefix"), "set-prefixes")
    discard(profiles)
    prints = materialize(own.groupBy("fp").agg(F.min("rep").alias("rep")), "fingerprint-classes")
    links = fingerprint_candidates(prints, sampled_routes(64 * words, sample, routes), radius)
    links = links.union(own.join(prints.select("fp", F.col("rep").alias("b")), "fp").select("rep", "b"))  # sets of one fingerprint
    tokens = own.select("rep", "size", F.posexplode("prefix").alias("pos", "token"))
    found = tokens.repartition("token").sortWithinPartitions("token", "rep").mapInArrow(_prefix_pairs(share, crowd), "token long, a long, b long, pos int")
    found = materialize(found, "prefix-pairs")
    pairs = links.union(found.where("token is null").select("a", "b")).where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    pairs = materialize(pairs, "candidates")
    edges = jaccard_edges(materialize(possible_pairs(pairs, own, share), "possible"), classes, texts, width, share)
    parts = components(edges)
    rows = found.where("token is not null").select("token", F.col("a").alias("rep"), F.col("b").cast("int").alias("size"), "pos")
    rows = rows.join(parts.withColumnRenamed("node", "rep"), "rep", "left").select("token", "rep", "size", "pos", F.coalesce("component", "rep").alias("part"))
    rows = materialize(rows, "crowded")
    open_ = rows.groupBy("token").agg(F.min("part").alias("low"), F.max("part").alias("high")).where("low < high").select("token")
    crossing = rows.join(open_, "token", "left_semi").repartition("token").sortWithinPartitions("token", "rep").mapInArrow(_crossing_pairs(share), "a long, b long")
    crossing = materialize(possible_pairs(crossing.distinct().join(pairs, ["a", "b"], "left_anti"), own, share), "candidates")
    if not crossing.isEmpty():
        parts = components(edges.union(jaccard_edges(crossing, classes, texts, width, share)))
    label = classes.join(parts.withColumnRenamed("node", "rep"), "rep", "left").select("key", F.coalesce("component", "rep").alias("component_id"))
    return keys.join(label, "key").select("doc_id", "component_id")


def drop_near_copies(docs: DataFrame, **options) -> DataFrame:
    """Rows of ``docs`` whose document is the smallest of its near-copy group (all columns kept).

    Groups are those of ``near_copy_groups``: Jaccard similarity of 0.8 or more between the sets of five-word
    shingles. Texts without words have nothing to compare and all stay. Rows that repeat a ``doc_id`` stay or go
    together. Rows with a null ``doc_id`` count after all others, those of one text as one document. An empty table
    stays empty; other columns are not looked at.
    """
    empty = F.coalesce(F.regexp_like("text", F.lit(r"[^ \t-\r]")), F.lit(False)) == F.lit(False)
    node = F.coalesce("doc_id", F.lit(1 << 62) + F.shiftrightunsigned(F.xxhash64("text"), 2))
    groups = near_copy_groups(docs.where(~empty).select(node.alias("doc_id"), "text"), **options)
    gone = materialize(groups.where("doc_id <> component_id").select(F.col("doc_id").alias("_gone")).distinct(), "near-copies")
    return docs.join(gone, node == F.col("_gone"), "left_anti")
