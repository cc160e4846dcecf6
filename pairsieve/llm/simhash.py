"""SimHash near-duplicate detection with bit-sliced comparison.

A fingerprint holds, for each of its bits, the majority of the bits of the hashes of all word shingles.
Two fingerprints are linked at ``radius`` or fewer differing bits.

``near_copies`` uses 64 bits and finds every link. The bits are cut into bands, and since at most
``radius`` bands can differ, two linked fingerprints agree on all bands but ``radius`` of them for some
choice; one table per choice groups the distinct fingerprints by the bands that must agree. With six bands a
group differs in 22 bits at most, so its size has a proven bound.

``similar_texts`` is for links by similarity (five-word shingles, 0.8 or more) and is exact: it finds all pairs
whose sets of distinct shingles have that Jaccard index, and no others (``jaccard.py``). ``near_or_similar_texts`` has the links of both.

Within a group, bits are stored as planes (one word of a plane holds one bit of 64 fingerprints),
distances of whole blocks are added up in carry-save counters, and a block is left as soon as every lane
is beyond the radius. A group gives one edge per linked node, never all pairs, and fingerprints
that are in one tree already are not compared again; components are the same.

Null texts are empty (fingerprint zero, linked like any other). Very long texts are hashed whole, their bits counted by
stretches. Repeated rows share a component; of ties the least doc_id names it. A null
doc_id never names a component unless all ids of it are null. Extra columns are ignored by
``near_copies`` and kept by ``drop_near_copies``. Empty tables give empty results.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairsieve.llm import jaccard
from pairsieve.llm.components import components
from pairsieve.llm.texts import lower_ascii, words_of
from pairsieve.runtime import bound_arrow, lean, release, written

#: Groups over this size are cut again by the bits on which they may still differ.
SPLIT_OVER = 4096
#: Groups up to this size are compared pair by pair, many groups at a time.
SMALL = 100
#: Pairs of small groups compared together.
LANES = 1 << 16
#: Fingerprints of a group that are compared with all others before trees are counted.
LEADERS = 64

# Two odd 64-bit constants that mix a hash.
MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)


def shingle_hashes(words, n: int):
    """XXH64 (seed 42) of the n-word shingles of a column of words, blank-joined, repeats included."""
    many = F.transform(
        F.slice(words, F.lit(1), F.greatest(F.size(words) - (n - 1), F.lit(0))),
        lambda w, i: F.xxhash64(F.concat_ws(" ", w, *[F.get(words, i + k) for k in range(1, n)])),
    )
    one = F.array(F.xxhash64(F.concat_ws(" ", words)))
    none = F.array().cast("array<bigint>")
    return F.when(F.size(words) >= n, many).when(F.size(words) > 0, one).otherwise(none)


def fingerprints(docs: DataFrame, text: str = "text", shingle: int = 3, words: int = 1) -> DataFrame:
    """doc_id, code (xxhash64 of the lower-cased text) and fp0, fp1, ...: ``words`` signed longs of the fingerprint.

    The first word is of the hashes themselves, each further one of the hashes mixed with a constant of its own.
    """
    bound_arrow(docs.sparkSession)
    lowered = lower_ascii(F.col(text))
    split = docs.select("doc_id", F.xxhash64(lowered).alias("code"), words_of(lowered).alias("words"))
    hashed = split.select("doc_id", "code", shingle_hashes(F.col("words"), shingle).alias("h"))

    def mixed(values, k):
        if not k:
            return values
        with np.errstate(over="ignore"):
            x = (values.view(np.uint64) ^ np.uint64(MIX[0] >> k)) * np.uint64(MIX[k % 2] | 1)
            x = (x ^ (x >> np.uint64(29))) * np.uint64(MIX[1])
            return (x ^ (x >> np.uint64(32))).view(np.int64)

    def majority(batches):
        for batch in batches:
            lists = batch.column("h")
            bounds = lists.offsets.to_numpy().astype(np.int64)
            values = lists.values.to_numpy(zero_copy_only=False)
            prints = np.zeros((words, len(lists)), np.int64)
            for row, (x, y) in enumerate(zip(bounds[:-1], bounds[1:])):
                for k in range(words if y > x else 0):
                    set_bits = np.zeros(64, np.int64)
                    for at in range(x, y, 1 << 16):
                        part = mixed(values[at : min(y, at + (1 << 16))].astype("<i8"), k)
                        set_bits += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(
                            axis=0, dtype=np.int64
                        )
                    prints[k, row] = np.packbits(2 * set_bits > y - x, bitorder="little").view("<i8")[0]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("code"), *map(pa.array, prints)],
                ["doc_id", "code", *[f"fp{k}" for k in range(words)]],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return hashed.mapInArrow(lean(majority), f"doc_id {kind}, code long" + "".join(f", fp{k} long" for k in range(words)))


def band_masks(radius: int, bands: int = 6) -> list[int]:
    """Signed 64-bit masks of the bits that must agree, one for each choice of ``radius`` free bands."""
    edges = [round(64 * k / bands) for k in range(bands + 1)]
    parts = [sum(1 << b for b in range(x, y)) for x, y in zip(edges, edges[1:])]
    masks = []
    for free in combinations(range(bands), radius):
        mask = sum(p for k, p in enumerate(parts) if k not in free)
        masks.append(mask - (1 << 64) if mask >> 63 else mask)
    return masks


def planes(values: np.ndarray) -> np.ndarray:
    """[64 * words, lanes / 64] bit planes of uint64 values [lanes, words]: bit j of plane 64 w + k is bit k of word w of value j."""
    values = values.reshape(len(values), -1)
    pad = -len(values) % 64
    if pad:
        values = np.concatenate([values, np.zeros((pad, values.shape[1]), np.uint64)])
    flat = np.ascontiguousarray(values.astype("<u8")).view(np.uint8).reshape(len(values), -1)
    bits = np.unpackbits(flat, axis=1, bitorder="little")
    return np.ascontiguousarray(np.packbits(bits.T, axis=1, bitorder="little")).view("<u8")


class LaneCounter:
    """Distances of many lanes at once, kept as bit-sliced numbers that stop beyond the radius."""

    def __init__(self, shape, radius: int):
        self.radius = radius
        self.digits = [np.zeros(shape, np.uint64) for _ in range((radius + 1).bit_length())]
        self.over = np.zeros(shape, np.uint64)

    def add(self, bit: np.ndarray) -> None:
        for digit in self.digits:
            carry = digit & bit
            digit ^= bit
            bit = carry
        self.over |= bit

    def beyond(self) -> np.ndarray:
        """Lanes whose distance exceeds the radius."""
        more, same = np.zeros_like(self.over), ~np.zeros_like(self.over)
        for k in reversed(range(len(self.digits))):
            if self.radius >> k & 1:
                same &= self.digits[k]
            else:
                more |= same & self.digits[k]
                same &= ~self.digits[k]
        return self.over | more


def near_lanes(differences, shape, radius: int, step: int = 8) -> np.ndarray | None:
    """Lanes within the radius as a bit set; None once a block has no such lane left."""
    counter = LaneCounter(shape, radius)
    for k, bit in enumerate(differences, 1):
        counter.add(bit)
        if k % step == 0 and not (~counter.beyond()).any():
            return None
    return ~counter.beyond()


class Forest:
    """Union-find on positions 0..n-1 that reports only links which join two trees."""

    def __init__(self, n: int):
        self.parent = np.arange(n)

    def roots(self, at: np.ndarray) -> np.ndarray:
        found = self.parent[at]
        while True:
            further = self.parent[found]
            if np.array_equal(further, found):
                return found
            found = further

    def link(self, i: int, others: np.ndarray) -> np.ndarray:
        """Join i with the others; those of them that were needed."""
        mine = self.roots(np.array([i]))[0]
        roots, first = np.unique(self.roots(others), return_index=True)
        needed = roots != mine
        self.parent[roots[needed]] = mine
        self.parent[i] = mine
        return others[first[needed]]


def links_of_large(values: np.ndarray, bits: list[int], radius: int) -> list[tuple[int, int]]:
    """Forest links (positions) of a group that agrees outside ``bits``. ``values``: uint64 [n] or [n, words]."""
    n, found = len(values), []
    if n > SPLIT_OVER and len(bits) > 3 * (radius + 1) and values.ndim == 1:
        for k in range(radius + 1):
            band = bits[k :: radius + 1]
            rest = [b for b in bits if b not in set(band)]
            key = values & np.uint64(sum(1 << b for b in band))
            order = np.argsort(key, kind="stable")
            starts = np.flatnonzero(np.concatenate([[True], np.diff(key[order]) != 0]))
            for x, y in zip(starts, [*starts[1:], n]):
                if y - x > 1:
                    part = order[x:y]
                    found += [(part[i], part[j]) for i, j in links_of_large(values[part], rest, radius)]
        return found
    sliced = planes(values)[bits]
    width = sliced.shape[1]
    table = values.reshape(n, -1)
    forest = Forest(n)
    at_once = max(1, (1 << 15) // width)

    def ask(queries):
        """Compare the fingerprints at these positions with the whole group."""
        for k in range(0, len(queries), at_once):
            part = queries[k : k + at_once]
            flips = (-((table[part, b // 64] >> np.uint64(b % 64)) & np.uint64(1)).astype(np.int64) for b in bits)
            differences = (sliced[j][None, :] ^ f.astype(np.uint64)[:, None] for j, f in enumerate(flips))
            lanes = near_lanes(differences, (len(part), width), radius)
            if lanes is None:
                continue
            hits = np.unpackbits(lanes.astype("<u8").view(np.uint8).reshape(len(part), -1), axis=1, bitorder="little")[:, :n]
            for row, i in enumerate(part):
                others = np.flatnonzero(hits[row])
                others = others[others != i]
                if len(others):
                    found.extend((i, j) for j in forest.link(i, others))

    # A few leaders first: they gather most of a group of copies into one tree, within which no more pairs matter.
    ask(np.arange(min(n, LEADERS)))
    if n > LEADERS:
        roots = forest.roots(np.arange(n))
        largest = np.bincount(roots).argmax()
        rest = np.flatnonzero(roots != largest)
        ask(rest[rest >= LEADERS])
    return found


def links_of_pairs(left: np.ndarray, right: np.ndarray, radius: int) -> np.ndarray:
    """Which of the given pairs lie within the radius, 64 pairs to a word."""
    lanes = near_lanes(iter(planes(left ^ right)), (len(left) + 63) // 64, radius)
    if lanes is None:
        return np.zeros(len(left), bool)
    return np.unpackbits(lanes.astype("<u8").view(np.uint8), bitorder="little")[: len(left)].astype(bool)


def star_edges(nodes: np.ndarray, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each node of a tree with the tree's least node, from links between positions.

    Tables meet the same copies again and again; a common partner makes most of their edges equal, so that few
    are left per node once repeats are dropped.
    """
    least = nodes.copy()
    while len(i):
        low = np.minimum(least[i], least[j])
        if (least[i] == low).all() and (least[j] == low).all():
            break
        np.minimum.at(least, i, low)
        np.minimum.at(least, j, low)
    moved = least != nodes
    return nodes[moved], least[moved]


def candidate_links(prints: DataFrame, tables: list[tuple[int, int]], radius: int, words: int = 1) -> DataFrame:
    """Edges (a, b) between the nodes of ``prints`` (node, fp0, ..., one row per fingerprint or text).

    ``tables``: (word, mask of the bits that must agree). The linked nodes of a group form trees; each node comes
    out with the least node of its tree.
    """
    bound_arrow(prints.sparkSession)
    names = [f"fp{k}" for k in range(words)]
    keys = [F.struct(F.lit(t).alias("t"), F.col(f"fp{w}").bitwiseAND(F.lit(m).cast("long")).alias("key")) for t, (w, m) in enumerate(tables)]
    keyed = (
        prints.select("node", *names, F.explode(F.array(*keys)).alias("x"))
        .select(F.col("x.t").alias("t"), F.col("x.key").alias("key"), "node", *names)
        .repartition("t", "key")
        .sortWithinPartitions("t", "key")
    )
    free = [[b for b in range(64 * words) if b // 64 != w or not (m >> (b % 64)) & 1] for w, m in tables]

    def small_links(groups):
        """Links of small groups: all their pairs together."""
        nodes, left, right, base = [], [], [], 0
        for node, _ in groups:
            i, j = np.triu_indices(len(node), 1)
            left.append(i + base)
            right.append(j + base)
            nodes.append(node)
            base += len(node)
        nodes, values = np.concatenate(nodes), np.concatenate([v for _, v in groups])
        left, right = np.concatenate(left), np.concatenate(right)
        near = links_of_pairs(values[left], values[right], radius)
        return star_edges(nodes, left[near], right[near])

    def compare(batches):
        held, held_key, waiting, lanes = [], None, [], 0

        def close(group_key, parts):
            nonlocal waiting, lanes
            node = np.concatenate([p[0] for p in parts])
            values = np.concatenate([p[1] for p in parts])
            if len(node) > SMALL:
                pairs = links_of_large(values[:, 0] if words == 1 else values, free[group_key[0]], radius)
                if pairs:
                    return star_edges(node, *np.array(pairs).T)
            elif len(node) > 1:
                waiting.append((node, values))
                lanes += len(node) * (len(node) - 1) // 2
            return None

        def out(a, b):
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

        for batch in batches:
            t, key, node = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("t", "key", "node"))
            if not len(t):
                continue
            fp = np.stack([batch.column(c).to_numpy(zero_copy_only=False) for c in names], axis=1).view(np.uint64)
            starts = np.flatnonzero(np.concatenate([[True], (np.diff(t) != 0) | (np.diff(key) != 0)]))
            for x, y in zip(starts, [*starts[1:], len(t)]):
                now = (int(t[x]), int(key[x]))
                if now != held_key:
                    if held and (done := close(held_key, held)) is not None:
                        yield out(*done)
                    held, held_key = [], now
                held.append((node[x:y], fp[x:y]))
            if lanes > LANES:
                yield out(*small_links(waiting))
                waiting, lanes = [], 0
        if held and (done := close(held_key, held)) is not None:
            yield out(*done)
        if waiting:
            yield out(*small_links(waiting))

    return keyed.mapInArrow(lean(compare), "a long, b long")


def _grouped(rows: DataFrame, node: str, tables, radius: int, words: int) -> DataFrame:
    """``rows`` with root and component_id; one vertex per distinct ``node``."""
    names = [f"fp{k}" for k in range(words)]
    prints = rows.groupBy(F.col(node).alias("node")).agg(F.min("doc_id").alias("least"), *[F.first(n).alias(n) for n in names if n != node])
    if node in names:
        prints = prints.withColumn(node, F.col("node"))
    roots = components(candidate_links(prints.select("node", *names), tables, radius, words))
    rooted = prints.select("node", "least").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    named = written(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "components")
    of_node = rooted.select("node", "root").join(named, "root")
    return rows.join(of_node, rows[node] == of_node["node"]).select("doc_id", "code", "fp0", "root", "component_id")


def near_copies(docs: DataFrame, text: str = "text", shingle: int = 3, radius: int = 2, bands: int = 6) -> DataFrame:
    """doc_id, code, fp, root and component_id (the least doc_id that its links reach) of every row."""
    rows = written(fingerprints(docs, text, shingle), "fingerprints")
    tables = [(0, m) for m in band_masks(radius, bands)]
    return _grouped(rows, "fp0", tables, radius, 1).withColumnRenamed("fp0", "fp")


def similar_texts(docs: DataFrame, text: str = "text", shingle: int = 5, least: tuple[int, int] = jaccard.LEAST, known: DataFrame | None = None) -> DataFrame:
    """doc_id, code, root and component_id of every row, for links by similarity and the links ``known`` (a, b: codes) besides;
    vertices are distinct texts.

    A text of fewer words than ``shingle`` has one shingle, all of it; texts without words are one vertex's equals.
    """
    lowered = lower_ascii(F.col(text))
    coded = docs.select(F.xxhash64(lowered).alias("node"), lowered.alias("text"))

    def sets_of(nodes):
        some = coded if nodes is None else coded.join(nodes, "node", "left_semi")
        split = some.select("node", words_of(F.col("text")).alias("words"))
        hashed = split.select("node", F.array_distinct(shingle_hashes(F.col("words"), shingle)).alias("h"))
        return hashed.select("node", F.when(F.size("h") > 0, F.col("h")).otherwise(F.array(F.xxhash64(F.lit("")))).alias("h"))

    roots = components(jaccard.links(sets_of, least, known))
    rows = docs.select("doc_id", F.xxhash64(lowered).alias("code"))
    rooted = rows.join(roots.withColumnRenamed("node", "code"), "code", "left").withColumn("root", F.coalesce("root", "code"))
    named = written(rooted.groupBy("root").agg(F.min("doc_id").alias("component_id")), "components")
    return rooted.join(named, "root").select("doc_id", "code", "root", "component_id")


def near_or_similar_texts(docs: DataFrame, text: str = "text") -> DataFrame:
    """doc_id, code, root and component_id of every row, for the links of ``near_copies`` and those of ``similar_texts`` together: a
    component is what either kind, or both by turns, can reach."""
    found = written(near_copies(docs, text).select("code", "root").distinct(), "near-codes")
    first = found.groupBy("root").agg(F.min("code").alias("b"))
    known = written(found.join(first, "root").where("code != b").select(F.col("code").alias("a"), "b").distinct(), "near-links")
    release(docs.sparkSession)
    return similar_texts(docs, text, known=known)


def drop_near_copies(docs: DataFrame, text: str = "text", find=near_copies, **how) -> DataFrame:
    """The rows that stay: of each component the one with the least doc_id (null ids last), with all
    its columns. Of rows with one doc_id and one lower-cased text, one stays. ``find`` is near_copies, similar_texts or
    near_or_similar_texts."""
    found = written(find(docs, text, **how), "near-copies")
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "code")
    best = found.groupBy("root").agg(F.min(order).alias("x"))
    stay = best.select(F.col("x.doc_id").alias("id"), F.col("x.code").alias("code"))
    columns = [F.col(f"`{c}`") for c in docs.columns]
    hashed = F.xxhash64(*[c for c, f in zip(columns, docs.schema) if not isinstance(f.dataType, T.MapType)])
    code = F.xxhash64(lower_ascii(F.col(text)))
    rows = docs.select(F.struct(*columns).alias("row"), hashed.alias("h"), F.col("doc_id").alias("own"), code.alias("own_code"))
    kept = rows.join(stay, F.col("own").eqNullSafe(F.col("id")) & (F.col("own_code") == F.col("code")), "left_semi")
    if found.groupBy("doc_id", "code").count().where("count > 1").limit(1).count():
        kept = kept.groupBy("own", "own_code").agg(F.min_by("row", "h").alias("row"))
    return kept.select(*[F.col("row").getField(c).alias(c) for c in docs.columns])
