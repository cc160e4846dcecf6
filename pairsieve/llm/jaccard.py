"""All pairs of sets at or over a Jaccard index, without loss: prefixes find candidates, whole sets decide.

Any order of the elements will do: with n elements in a set and index p/q, two sets that reach the index share one of
their first n - ceil(p n / q) + 1 elements. Elements that a hashed sample shows to be common come last, so that
prefixes hold rare ones; the sample changes the cost alone and never the result.

Pairs of one component matter only until it is joined. First every set is compared with the one of each of its elements
that meets most others, which joins large groups of copies; then only pairs across components are candidates. A
candidate first passes a comparison of parity sketches, which never drops a pair that reaches the index.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairsieve.llm.components import components
from pairsieve.llm.texts import checked_broadcast
from pairsieve.runtime import bound_arrow, lean, release, written

#: Least index, as a fraction.
LEAST = (4, 5)
#: One of so many sets is looked at for common elements; so many elements are held at most; so often they occur there.
SAMPLE, COMMON, OFTEN = 16, 200_000, 4
#: Words of 64 bits of a sketch, and the bits of a hash that choose one of its bits.
SKETCH, SKETCH_BITS = 16, 10
#: Nodes of pairs that are broadcast to the texts; more are joined by shuffle.
NODES = 500_000


def common_elements(sets: DataFrame) -> np.ndarray:
    """Elements that come last, the most common at the very end."""
    # The outer form: explode itself would push a filter on the sets down to where their hashes are made, and make them again.
    some = sets.where(F.pmod(F.xxhash64("node"), F.lit(SAMPLE)) == 0).select(F.explode_outer("h").alias("e"))
    often = some.groupBy("e").count().where(F.col("count") >= OFTEN).orderBy(F.desc("count"), "e").limit(COMMON)
    return often.select("e").toArrow().column("e").to_numpy()[::-1].astype(np.int64)


def prefixes(sets: DataFrame, least: tuple[int, int] = LEAST) -> DataFrame:
    """(e, node, n, at): the first elements of each set (node, h), its size and the place of the element."""
    bound_arrow(sets.sparkSession)
    common = common_elements(sets)
    by_value = np.argsort(common, kind="stable")
    ordered = common[by_value]
    p, q = least

    def first(batches):
        for batch in batches:
            lists = batch.column("h")
            bounds = lists.offsets.to_numpy().astype(np.int64)
            values = lists.values.to_numpy(zero_copy_only=False).astype(np.int64)
            found, sizes = [], np.zeros(len(lists), np.int64)
            for row, (x, y) in enumerate(zip(bounds[:-1], bounds[1:])):
                own = np.unique(values[x:y])
                n = sizes[row] = len(own)
                if len(ordered):
                    place = np.minimum(np.searchsorted(ordered, own), len(ordered) - 1)
                    rank = np.where(ordered[place] == own, by_value[place], -1)
                    own = own[np.argsort(rank, kind="stable")]
                found.append(own[: n - (p * n + q - 1) // q + 1])
            counts = np.array([len(x) for x in found], np.int64)
            nodes = np.repeat(batch.column("node").to_numpy(zero_copy_only=False), counts)
            at = np.concatenate([np.arange(k) for k in counts]) if len(counts) else counts
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate(found) if found else counts), pa.array(nodes), pa.array(np.repeat(sizes, counts), pa.int32()), pa.array(at, pa.int32())],
                ["e", "node", "n", "at"],
            )

    return sets.mapInArrow(lean(first), "e long, node long, n int, at int")


def may_reach(n: Column, at: Column, m: Column, also: Column, least: tuple[int, int]) -> Column:
    """True for a pair that reaches the index at the first element it shares: sizes, and elements from there on."""
    p, q = least
    left = F.lit(1) + F.least(n - at - 1, m - also - 1)
    return (F.least(n, m) * q >= F.greatest(n, m) * p) & (left * (p + q) >= (n + m) * p)


def sketches(sets: DataFrame) -> DataFrame:
    """(node, n, s): the size of each set (node, h) and SKETCH words of 64 bits, each bit the parity of the elements that hash to it.

    An element that two sets do not share flips one bit of one sketch, so sketches differ in as many bits at most as
    the sets differ in elements.
    """
    bound_arrow(sets.sparkSession)

    def sketch(batches):
        for batch in batches:
            lists = batch.column("h")
            bounds = lists.offsets.to_numpy().astype(np.int64)
            values = lists.values.to_numpy(zero_copy_only=False).astype(np.int64)
            sizes = np.diff(bounds)
            found = np.zeros((len(sizes), SKETCH), "<i8")
            for row, (x, y) in enumerate(zip(bounds[:-1], bounds[1:])):
                odd = np.bincount(values[x:y].view(np.uint64) >> np.uint64(64 - SKETCH_BITS), minlength=64 * SKETCH) & 1
                found[row] = np.packbits(odd.astype(np.uint8), bitorder="little").view("<i8")
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, SKETCH * len(sizes) + 1, SKETCH, np.int32)), pa.array(found.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column("node"), pa.array(sizes, pa.int32()), lists], ["node", "n", "s"])

    return sets.mapInArrow(lean(sketch), "node long, n int, s array<bigint>")


def nodes_of(pairs: DataFrame) -> DataFrame:
    return written(pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct(), "nodes")


def verified(pairs: DataFrame, sets_of, least: tuple[int, int]) -> DataFrame:
    """The pairs (a, b) whose whole sets reach the index; sets are made for the nodes of pairs alone.

    Sketches come first: pairs whose sketches differ in more bits than sets at the index differ in elements cannot reach it,
    and only the sets of the others are moved.
    """
    p, q = least
    pairs = written(pairs.distinct(), "pairs")
    small = sketches(sets_of(checked_broadcast(nodes_of(pairs), NODES))).groupBy("node").agg(F.first("n").alias("n"), F.first("s").alias("s"))
    small = written(small, "sketches")  # joins of plain tables, so that the pairs of a node that has many are split
    left, right = (small.select(F.col("node").alias(c), F.col("n").alias(f"n{c}"), F.col("s").alias(f"s{c}")) for c in "ab")
    differ = sum(F.bit_count(F.col("sa")[k].bitwiseXOR(F.col("sb")[k])) for k in range(SKETCH))
    near = pairs.join(left.hint("merge"), "a").join(right.hint("merge"), "b").where(differ * (p + q) <= (F.col("na") + F.col("nb")) * (q - p))
    pairs = written(near.select("a", "b"), "near-pairs")
    needed = written(sets_of(checked_broadcast(nodes_of(pairs), NODES)).groupBy("node").agg(F.first("h").alias("h")), "sets")
    left, right = (needed.select(F.col("node").alias(c), F.col("h").alias(f"h{c}")) for c in "ab")
    shared = F.size(F.array_intersect("ha", "hb"))
    reached = shared * (p + q) >= (F.size("ha") + F.size("hb")) * p
    return pairs.join(left.hint("merge"), "a").join(right.hint("merge"), "b").where(reached).select("a", "b")


def links(sets_of, least: tuple[int, int] = LEAST, known: DataFrame | None = None) -> DataFrame:
    """Edges (a, b) with the components of all pairs of sets at or over the index; no edge is below it but those of ``known``
    (a, b), which belong to the result: pairs that they join are not compared across components again.

    ``sets_of(nodes)`` gives the rows (node, h: distinct longs) of a table of nodes, or all of them for None. Rows of
    one node have equal sets.
    """
    of_e = Window.partitionBy("e")
    met = prefixes(sets_of(None), least).withColumns({"many": F.count("node").over(of_e), "other": F.min("node").over(of_e) != F.max("node").over(of_e)})
    shared = written(met.where("other").drop("other").distinct(), "shared")
    meets = shared.groupBy("node").agg(F.sum("many").alias("meets"))
    best = F.max_by(F.struct("node", "n", "at"), F.struct("meets", "node"))
    hubs = shared.join(meets, "node").groupBy("e").agg(best.alias("hub"))
    star = shared.join(hubs, "e").where(F.col("node") != F.col("hub.node"))
    star = star.where(may_reach(F.col("n"), F.col("at"), F.col("hub.n"), F.col("hub.at"), least))
    first = written(verified(star.select(F.col("hub.node").alias("a"), F.col("node").alias("b")), sets_of, least), "links")
    if known is not None:
        first = first.union(known.select("a", "b"))
    release(first.sparkSession)

    tagged = shared.join(components(first), "node", "left").withColumn("root", F.coalesce("root", "node"))
    apart = tagged.groupBy("e").agg(F.min("root").alias("x"), F.max("root").alias("y")).where("x != y").select("e")
    tagged = written(tagged.join(apart, "e", "left_semi"), "tagged", by="e")
    release(tagged.sparkSession)
    x, y = tagged.alias("x"), tagged.alias("y")
    across = (F.col("x.e") == F.col("y.e")) & (F.col("x.node") < F.col("y.node")) & (F.col("x.root") != F.col("y.root"))
    reach = may_reach(F.col("x.n"), F.col("x.at"), F.col("y.n"), F.col("y.at"), least)
    rest = x.join(y, across & reach).select(F.col("x.node").alias("a"), F.col("y.node").alias("b"))
    return first.union(verified(rest, sets_of, least))
