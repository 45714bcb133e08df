"""N-gram Jaccard join: universe partition, pigeonhole with one-deletion neighbourhoods, and exact verification.

Sets a and b that link differ in at most (|a| + |b|) / 7 elements: |a| / 3 seen from the smaller, 2 |b| / 7 from the larger.
Sets fall in bands of sizes; in each band the universe of shingles is hashed into segments, and the part of a set in
a segment is a subset. A set is indexed in its own band, and in the one below where a smaller partner may lie. A difference
of d in all segments together leaves some segment where the two differ in v at most, if the allocation
of v (-1: unused, 0: subsets must be equal, 1: one deletion apart) has a sum of v + 1 over the segments above d. Empty segments are unused.

Allocation is by cost, from exact counts over all sets. A signature held by more than ``SHARED`` sets is frequent, and left unused
while the other segments of the set reach the sum. What a signature costs depends on the signature alone, so partners agree on it.

1. Subsets, about two to four shingles each, and a third more of them than the sum asks for. Every set with a signature meets the
   smallest of its group (a star). Links found give labels; groups inside one label are settled. Small groups that aren't are
   compared in pairs, which is at most ``SHARED`` / 2 pairs a row. Only sets whose frequent, unsettled segments leave too
   small a sum go on; a pair needs one partner that doesn't.
2. Those are indexed anew: larger segments with all their one-deletion neighbours, and single shingles as the finest partition, where
   a smaller partner has at most |a| / 7 shingles and any at most |a| / 4 without a match.
3. What is left are sets made nearly all of frequent shingles in groups that are not one component. Those that
   can't find their larger partners are the query set; they are compared in blocks with the others of their sizes.

Pairs are cut by sizes, by histograms over the hashed universe and by parities of two to four cells a shingle, all of which are lower bounds
of the difference, then verified on the whole sets. Equal sets are one node throughout.

Edge cases: null texts and texts without words have an empty set and link with nothing; a text of under five words is
one shingle; rows with a null id have their set's size and a null component; repeated rows share a node; an empty table gives an
empty result; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sparkcover.llm.components import Forest, components
from sparkcover.llm.shingles import MIX, finish, shingle_set
from sparkcover.runtime import drop_scratch, free_shuffles, materialize, trim

#: Largest size over smallest of a band.
BAND = 16 / 9
#: Segments over the least that serve the sum, with subsets alone and with deletions (which count two each).
SUBSETS, DELETIONS = 1.35, 0.7
#: Sets that may share a signature before it is frequent.
SHARED = 16
CELLS = 256
#: Low bits of a subset's signature that are zero, as 48 bits take less disk and room in a shuffle; signatures that meet by chance cost a comparison.
SHIFT = 16
MARKED = np.uint64((1 << 64) - (1 << (SHIFT + 1)))
#: Shingles of one side of a task in the last step.
BLOCK = 1 << 20
#: Rows of two ids in a batch of a Python task.
NARROW = 1 << 14
#: Rows of ids that may be broadcast, 24 bytes each; beyond it the join shuffles.
BROADCAST_ROWS = 1_000_000


# -- signatures of one set -----------------------------------------------------------------------------
@cache
def largest(k: int) -> int:
    """The largest size of band k."""
    return int(np.ceil(BAND ** (k + 1) - 1e-9)) - 1


def band(n: int) -> int:
    k = 0
    while largest(k) < n:
        k += 1
    return k


def schemes(n: int) -> list[tuple[int, int]]:
    """(band, most differences to a partner there) of a set of n shingles."""
    k = band(n)
    below = [(k - 1, 2 * n // 7)] if k and 3 * n <= 4 * largest(k - 1) else []
    return [(k, n // 3), *below]


def _segments(s: np.ndarray, k: int, factor: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(shingles in order of segment, start of each non-empty segment, its number) in band k."""
    m = np.uint64(max(1, round(factor * (2 * largest(k) / 7 + 1))))
    seg = finish(s ^ MIX[1]) % m
    order = np.argsort(seg.astype(np.uint16) if m <= 1 << 16 else seg, kind="stable")  # shingles are sorted, so each segment's are too; few bits sort by radix
    seg = seg[order]
    starts = np.flatnonzero(np.concatenate([[True], seg[1:] != seg[:-1]]))
    return s[order], starts, seg[starts]


def subsets(s: np.ndarray) -> tuple[np.ndarray, list[int | None]]:
    """(signatures of the non-empty segments, spare ones of the even and of the odd band); bit ``SHIFT`` is the band's."""
    out, spare = [], [None, None]
    for k, allowed in schemes(len(s)):
        own, starts, number = _segments(s, k, SUBSETS)
        total = np.add.reduceat(finish(own ^ MIX[2]), starts)
        sig = finish(total ^ finish(number * MIX[3] + np.uint64(k + 1)))
        out.append((sig & MARKED) | np.uint64((k & 1) << SHIFT))
        spare[k & 1] = len(sig) - allowed - 1
    return np.concatenate(out), spare


def neighbourhoods(s: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(signature, place of its segment, is it the whole subset) in band k; the deletion of an only shingle is left out."""
    own, starts, number = _segments(s, k, DELETIONS)
    sizes = np.diff(np.append(starts, len(own)))
    mixed = finish(own ^ MIX[2])
    total = np.add.reduceat(mixed, starts)
    at = np.repeat(np.arange(len(starts)), sizes)
    several = (sizes > 1)[at]
    less = (total[at] - mixed)[several]
    places = np.concatenate([np.arange(len(starts)), at[several]])
    sig = finish(np.concatenate([total, less]) ^ finish(number[places] * MIX[0] + np.uint64(k + 1)))
    return sig, places, np.arange(len(sig)) < len(starts)


def single(s: np.ndarray) -> np.ndarray:
    return finish(s ^ MIX[4])


def fine_signatures(s: np.ndarray) -> np.ndarray:
    return np.unique(np.concatenate([single(s), *(neighbourhoods(s, k)[0] for k, _ in schemes(len(s)))]))


def served(s: np.ndarray, frequent: np.ndarray) -> tuple[bool, bool]:
    """Without its ``frequent`` signatures, does the set still meet all its partners, and does it meet the larger ones?"""
    n, left = len(s), int((~np.isin(single(s), frequent)).sum())
    if left > n // 4:
        return True, True
    for k, allowed in schemes(n):
        sig, places, whole = neighbourhoods(s, k)
        used = ~np.isin(sig, frequent)
        subset = used[whole]
        more = np.bincount(places[~whole], minlength=len(subset)) > 0
        failed = np.bincount(places[~whole], weights=~used[~whole], minlength=len(subset)) > 0
        if int((subset * (1 + (more & ~failed))).sum()) <= allowed:
            return False, left > n // 7
    return True, True


def histogram(s: np.ndarray) -> bytes:
    cells = np.bincount((finish(s ^ MIX[3]) >> np.uint64(56)).astype(np.int64), minlength=CELLS)
    return np.minimum(cells, 255).astype(np.uint8).tobytes()


def parities(s: np.ndarray) -> bytes:
    """Is the number of shingles in a cell odd? A bit for each of 2**k cells, two to four cells a shingle."""
    bits = 1 << max(6, (2 * len(s) - 1).bit_length())
    cells = np.bincount((finish(s ^ MIX[3]) & np.uint64(bits - 1)).astype(np.int64), minlength=bits)
    return np.packbits((cells & 1).astype(np.uint8)).tobytes()


def least_difference(p: bytes, q: bytes) -> int:
    """A lower bound of the difference of two sets from their parities: each shingle that only one has flips one cell."""
    x, y = np.frombuffer(p, np.uint8), np.frombuffer(q, np.uint8)
    while len(x) != len(y):  # cells i and i + half are one cell of the next coarser parities
        x, y = (x, y) if len(x) > len(y) else (y, x)
        half = len(x) // 2
        x = x[:half] ^ x[half:]
    return int(np.bitwise_count(x ^ y).sum())


def name_of(s: np.ndarray) -> tuple[int, int]:
    """128 bits that name a set: the node, and a proof that tells sets with equal nodes apart."""
    d = hashlib.blake2b(s.tobytes(), digest_size=16).digest()
    return int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True)


# -- steps ---------------------------------------------------------------------------------------------
def prepare(docs: DataFrame) -> DataFrame:
    """doc_id, n, node, proof, sigs, spare0, spare1, cells, odd: of each document; from sigs on only with the first copy in a task."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trim()
        seen: set[tuple[int, int]] = set()
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                n, nodes, proofs, sigs, even, odd, cells, flips = [], [], [], [], [], [], [], []
                for i, t in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    s = shingle_set(t)
                    name = name_of(s)
                    n.append(len(s))
                    nodes.append(name[0])
                    proofs.append(name[1])
                    sig, spare, cell, flip = None, (None, None), None, None
                    if len(s) and i is not None and name not in seen:
                        seen.add(name)
                        sig, spare = subsets(s)
                        sig, cell, flip = sig.view(np.int64), histogram(s), parities(s)
                    sigs.append(sig)
                    even.append(spare[0])
                    odd.append(spare[1])
                    cells.append(cell)
                    flips.append(flip)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array(nodes, pa.int64()), pa.array(proofs, pa.int64()), pa.array(sigs, pa.list_(pa.int64())),
                    pa.array(even, pa.int32()), pa.array(odd, pa.int32()), pa.array(cells, pa.binary()), pa.array(flips, pa.binary())], names=["doc_id", "n", "node", "proof", "sigs", "spare0", "spare1", "cells", "odd"])
        del seen
        trim()

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n long, node long, proof long, sigs array<long>, spare0 int, spare1 int, cells binary, odd binary")


def renamed(full: DataFrame, clashes: DataFrame) -> DataFrame:
    """Give sets that share a node, though their proofs differ, nodes of their own. About n*n / 2**64 sets do, hence the broadcast."""
    hit = F.broadcast(clashes.select(F.col("node").alias("__clash")))
    node = F.when(F.col("__clash").isNotNull(), F.xxhash64("node", "proof")).otherwise(F.col("node"))
    return full.join(hit, F.col("node") == F.col("__clash"), "left").withColumn("node", node).drop("__clash")


def _possible(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """Pairs (a, b) that sizes, histograms and parities don't rule out; parities are met only by what the others leave."""
    x = nodes.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("cells").alias("ca"))
    y = nodes.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("cells").alias("cb"))
    both = pairs.join(x, "a").join(y, "b").where("4 * na >= 3 * nb and 4 * nb >= 3 * na").select("a", "b", "na", "nb", "ca", "cb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                p, q = (np.frombuffer(b"".join(b.column(i).to_pylist()), np.uint8).reshape(-1, CELLS).astype(np.int16) for i in (4, 5))
                total = np.asarray(b.column(2)) + np.asarray(b.column(3))
                b = b.filter(pa.array(7 * np.abs(p - q).sum(1, dtype=np.int64) <= total))
            yield b.select(["a", "b", "na", "nb"])

    near = both.mapInArrow(run, "a long, b long, na long, nb long")
    near = near.join(nodes.select(F.col("node").alias("a"), F.col("odd").alias("oa")), "a").join(nodes.select(F.col("node").alias("b"), F.col("odd").alias("ob")), "b").select("a", "b", "na", "nb", "oa", "ob")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            apart = [least_difference(p, q) for p, q in zip(b.column(4).to_pylist(), b.column(5).to_pylist())]
            keep = 7 * np.array(apart, np.int64) <= np.asarray(b.column(2)) + np.asarray(b.column(3))
            yield b.filter(pa.array(keep, pa.bool_())).select(["a", "b"])

    return near.mapInArrow(cut, "a long, b long")


def _held(shared: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Of rows (sig, node) in order of sig, those of signatures that several rows hold, marked where more than ``shared`` do. A group waits until that is known."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sigs, nodes, hot = np.zeros(0, np.int64), np.zeros(0, np.int64), None  # rows that wait; a frequent signature whose rows may go on

        def out(keep: np.ndarray, frequent: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(sigs[keep]), pa.array(nodes[keep]), pa.array(frequent[keep])], names=["sig", "node", "frequent"])

        for b in batches:
            sigs, nodes = np.concatenate([sigs, np.asarray(b.column(0))]), np.concatenate([nodes, np.asarray(b.column(1))])
            if not len(sigs):
                continue
            starts = np.flatnonzero(np.concatenate([[True], sigs[1:] != sigs[:-1]]))
            sizes = np.diff(np.append(starts, len(sigs)))
            held = sizes.copy()
            if hot is not None and sigs[0] == hot:
                held[0] += shared
            wait = 0 if held[-1] > shared else int(sizes[-1])
            hot = None if wait else sigs[-1]
            done, held = len(sigs) - wait, np.repeat(held, sizes)
            yield out((held > 1) & (np.arange(len(sigs)) < done), held > shared)
            sigs, nodes = sigs[done:], nodes[done:]
        if len(sigs) > 1:
            yield out(np.ones(len(sigs), bool), np.zeros(len(sigs), bool))

    return run


def _sets(docs: DataFrame, wanted: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, elements) of the nodes asked for, read from the text of one document of each."""
    asked = materialize(wanted.join(nodes.select("node", "proof", "first"), "node"), "asked")
    few = asked.count() <= BROADCAST_ROWS
    side = F.broadcast(asked) if few else asked
    texts = docs.join(side, F.col("doc_id") == F.col("first")).select("node", "proof", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: set[int] = set()
        for b in batches:
            for at in range(0, b.num_rows, 256):
                ids, out = [], []
                for node, proof, t in zip(*(b.column(i).slice(at, 256).to_pylist() for i in range(3))):
                    s = shingle_set(t)
                    if name_of(s)[1] == proof and node not in done:  # an id may have several texts, or stand in several rows
                        done.add(node)
                        ids.append(node)
                        out.append(s.view(np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(out, pa.list_(pa.int64()))], names=["node", "elements"])
        trim()

    return texts.mapInArrow(run, "node long, elements array<long>").dropDuplicates(["node"])


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs that link, by exact intersection."""
    x, y = sets.select(F.col("node").alias("a"), F.col("elements").alias("ea")), sets.select(F.col("node").alias("b"), F.col("elements").alias("eb"))
    both = pairs.join(y, "b").join(x, "a").select("a", "b", "ea", "eb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = np.zeros(b.num_rows, bool)
            for i in range(b.num_rows):
                p, q = np.asarray(b.column(2)[i].values), np.asarray(b.column(3)[i].values)
                joint = np.concatenate([p, q])
                joint.sort()
                same = int((joint[1:] == joint[:-1]).sum())
                keep[i] = 100 * same >= 75 * (len(joint) - same)
            yield b.filter(pa.array(keep)).select(["a", "b"])

    return both.mapInArrow(run, "a long, b long")


class _Search:
    """The state of one join: documents, one row per node, and the links found so far."""

    def __init__(self, docs: DataFrame, nodes: DataFrame):
        self.docs, self.nodes, self.links, self.labels = docs, nodes, None, None

    def settle(self, df: DataFrame, tag: str, *over: DataFrame, **how) -> DataFrame:
        """Write ``df``, then give back the disk of its shuffles and of tables that are no longer read."""
        out = materialize(df, tag, **how)
        drop_scratch(*over)
        free_shuffles(self.docs.sparkSession)
        return out

    def labelled(self, df: DataFrame, key: str, label: str) -> DataFrame:
        """Adds a node's label. Nodes of one label are in one component; others may or may not be."""
        if self.labels is None:
            return df.withColumn(label, F.col(key))
        known = self.labels.select(F.col("node").alias("__node"), F.col("component").alias("__label"))
        return df.join(known, F.col(key) == F.col("__node"), "left").withColumn(label, F.coalesce("__label", key)).drop("__node", "__label")

    def link(self, found: DataFrame, tag: str, *over: DataFrame) -> None:
        found = self.settle(found, f"{tag}-links", *over)
        self.links = found if self.links is None else self.links.unionByName(found)

    def relabel(self, tag: str) -> None:
        """A node's label is the smallest node within two links: nodes of one label are in one component, which is all that labels are for."""
        both = self.links.select(F.col("a").alias("node"), F.col("b").alias("other")).unionByName(self.links.select(F.col("b").alias("node"), F.col("a").alias("other")))
        near = both.groupBy("node").agg(F.least("node", F.min("other")).alias("least")).select(F.col("node").alias("k"), "least")
        far = both.join(near, F.col("other") == F.col("k")).groupBy("node").agg(F.min("least").alias("far"))
        labels = far.join(near, F.col("node") == F.col("k")).select("node", F.least("far", "least").alias("component"))
        self.labels = self.settle(labels, f"{tag}-labels", *([self.labels] if self.labels is not None else []))

    def verify(self, pairs: DataFrame, tag: str, *over: DataFrame) -> None:
        pairs = self.settle(_possible(pairs, self.nodes), f"{tag}-possible", *over)
        sets = self.settle(_sets(self.docs, pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), self.nodes), f"{tag}-sets")
        self.link(_verified(pairs, sets), tag, pairs, sets)

    def round(self, rows: DataFrame, tag: str, *over: DataFrame) -> DataFrame:
        """Find the links that the signatures ``rows`` (sig, node) show; returns the frequent ones of unsettled groups."""
        dealt = rows.select("sig", "node").repartition("sig").sortWithinPartitions("sig")
        met = self.settle(dealt.mapInArrow(_held(SHARED), "sig long, node long, frequent boolean"), f"{tag}-met", *over, batch=NARROW)
        leaders = met.groupBy("sig").agg(F.min("node").alias("a"))
        stars = met.join(leaders, "sig").where("node <> a").select("a", F.col("node").alias("b")).distinct()
        if self.labels is not None:
            stars = self.labelled(self.labelled(stars, "a", "la"), "b", "lb").where("la <> lb").select("a", "b")
        self.verify(stars, f"{tag}-star")
        self.relabel(tag)
        sized = self.labelled(met.join(self.nodes.select("node", "n"), "node"), "node", "label")
        placed = self.settle(sized.select("sig", "node", "n", "label", "frequent"), f"{tag}-placed", met)
        unsettled = placed.groupBy("sig").agg(F.min("label").alias("p"), F.max("label").alias("q")).where("p <> q").select("sig")
        placed = self.settle(placed.join(unsettled, "sig", "left_semi"), f"{tag}-unsettled", placed)
        few = placed.where("not frequent")
        one, two = (few.select("sig", F.col("node").alias(x), F.col("n").alias("n" + x), F.col("label").alias("l" + x)) for x in "ab")
        pairs = one.join(two, "sig").where("a < b and la <> lb and 4 * na >= 3 * nb and 4 * nb >= 3 * na").select("a", "b").distinct()
        self.verify(pairs, f"{tag}-pairs")
        return placed.where("frequent").select("sig", "node")


def _blocks(rest: DataFrame) -> DataFrame:
    """Links (a, b) between queries and larger sets: (node, elements, n, label, query) in blocks of like sizes."""
    rest = rest.withColumn("size", F.floor(F.log("n") / float(np.log(4 / 3)) + 1e-9).cast("int"))
    counts = rest.groupBy("size").agg(F.sum(F.col("query").cast("long")).alias("queries"), F.count(F.lit(1)).alias("sets"), F.max("n").alias("most"))
    per = F.greatest(F.lit(1), F.floor(F.lit(BLOCK) / F.col("most")))
    counts = materialize(counts.select(F.col("size").alias("at"), F.ceil(F.col("queries") / per).cast("int").alias("cuts"), F.ceil(F.col("sets") / per).cast("int").alias("chunks")), "sizes")  # a row per size class

    def spread(key: Column, n: Column) -> Column:
        return F.pmod(F.xxhash64(key), F.greatest(n, F.lit(1))).cast("int")

    own = F.broadcast(counts)
    asking = rest.where("query").join(own, F.col("size") == F.col("at")).withColumn("cut", spread(F.col("node"), F.col("cuts"))).drop("at", "cuts", "chunks")
    # a query of one size meets the sets of its own and of the next size
    asking = asking.withColumn("to", F.explode(F.array(F.col("size"), F.col("size") + 1))).join(own, F.col("to") == F.col("at"))
    asking = asking.withColumn("chunk", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1))).select(F.lit(True).alias("side"), "node", "elements", "n", "label", F.col("size").alias("from"), "cut", "to", "chunk")
    held = rest.join(own.select(F.col("at").alias("at2"), F.col("chunks").alias("c2")), F.col("size") == F.col("at2")).withColumn("chunk", spread(F.col("node"), F.col("c2"))).drop("at2", "c2")
    held = held.withColumn("from", F.explode(F.array(F.col("size"), F.col("size") - 1))).join(own, F.col("from") == F.col("at")).where("cuts > 0")
    held = held.withColumn("cut", F.explode(F.sequence(F.lit(0), F.col("cuts") - 1))).select(F.lit(False).alias("side"), "node", "elements", "n", "label", "from", "cut", F.col("size").alias("to"), "chunk")

    def compare(part: pd.DataFrame) -> pd.DataFrame:
        ask, give = part[part.side], part[~part.side]
        none = pd.DataFrame({"a": np.zeros(0, np.int64), "b": np.zeros(0, np.int64)})
        if not len(ask) or not len(give):
            return none
        owner = np.repeat(np.arange(len(ask)), ask.n.to_numpy())
        every = np.concatenate(ask.elements.to_list())
        order = np.argsort(every, kind="stable")
        every, owner = every[order], owner[order]
        ids, sizes, labels = ask.node.to_numpy(), ask.n.to_numpy(), ask.label.to_numpy()
        forest, found = Forest(len(ask)), []
        for node, n, label, own in zip(give.node, give.n, give.label, give.elements):
            lo, hi = np.searchsorted(every, own, "left"), np.searchsorted(every, own, "right")
            width = hi - lo
            at = np.repeat(hi - np.cumsum(width), width) + np.arange(width.sum())
            same = np.bincount(owner[at], minlength=len(ask))
            hit = np.flatnonzero((100 * same >= 75 * (sizes + n - same)) & (labels != label))
            if len(hit):
                # one link for each group of queries that this set joins
                _, first = np.unique(forest.root[hit], return_index=True)
                found.extend((ids[h], node) for h in hit[first])
                forest.link(hit[:-1], hit[1:])
        return pd.DataFrame(found, columns=["a", "b"]).astype(np.int64) if found else none

    return asking.unionByName(held).groupBy("from", "to", "cut", "chunk").applyInPandas(compare, "a long, b long")


def jaccard_groups(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """doc_id, n_shingles, component_id of every document."""
    docs = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    spark = docs.sparkSession
    full = materialize(prepare(docs), "shingled", codec="zstd")
    while True:
        # only emitted rows have a spare; reading it is cheaper than reading the signatures
        emits = F.col("spare0").isNotNull() | F.col("spare1").isNotNull()
        named = full.where("n > 0 and doc_id is not null")
        firsts = materialize(named.groupBy("node").agg(F.min("doc_id").alias("first"), F.min(F.when(emits, F.col("doc_id"))).alias("holder"), F.min("proof").alias("p"), F.max("proof").alias("q")), "firsts")
        clashes = firsts.where("p <> q").select("node")
        if clashes.isEmpty():
            break
        full = materialize(renamed(full, clashes), "renamed")
    wide = full.where(emits).select("node", "n", "proof", "spare0", "spare1", "cells", "odd", "doc_id")
    held = firsts.select("node", "first", "holder")
    nodes = wide.join(held, "node").where("doc_id = holder").drop("doc_id").dropDuplicates(["node"])
    nodes = materialize(nodes, "nodes")
    # copies in other tasks have signatures too: they go
    extras = materialize(full.where(emits).select("doc_id", "node").join(held, "node").where("doc_id <> holder").select(F.col("doc_id").alias("d"), F.col("node").alias("k")).distinct(), "extras")
    gone = F.broadcast(extras) if extras.count() <= BROADCAST_ROWS else extras
    sole = full.where(emits).join(gone, (F.col("doc_id") == F.col("d")) & (F.col("node") == F.col("k")), "left_anti")
    free_shuffles(spark)
    search = _Search(docs, nodes)
    named = materialize(full.select("doc_id", "n", "node"), "named")
    frequent = search.round(sole.select("node", F.explode("sigs").alias("sig")), "subset", full)
    # sets whose frequent, unsettled segments leave too few of the others
    lost = frequent.groupBy(F.col("node").alias("k")).agg(*[F.sum((F.shiftright("sig", SHIFT).bitwiseAND(1) == p).cast("int")).alias(f"lost{p}") for p in (0, 1)])
    short = nodes.join(lost, F.col("node") == F.col("k"), "left").where("coalesce(lost0, 0) > spare0 or coalesce(lost1, 0) > spare1")
    short = search.settle(short.select("node"), "short", frequent)
    sets = search.settle(_sets(docs, short, nodes), "short-sets", short)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 64):
                part = b.slice(at, 64)
                sigs = [fine_signatures(np.asarray(part.column(1)[i].values).view(np.uint64)).view(np.int64) for i in range(part.num_rows)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sigs, pa.list_(pa.int64()))], names=["node", "sigs"])

    fine = sets.mapInArrow(emit, "node long, sigs array<long>").select("node", F.explode("sigs").alias("sig"))
    frequent = search.round(fine, "fine")
    left = frequent.groupBy(F.col("node").alias("k")).agg(F.collect_list("sig").alias("frequent"))  # a set's own signatures

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rest, query = [], []
            for i in range(b.num_rows):
                strong, larger = served(np.asarray(b.column(1)[i].values).view(np.uint64), np.asarray(b.column(2)[i].values).view(np.uint64))
                rest.append(not strong)
                query.append(not larger)
            out = pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([len(b.column(1)[i]) for i in range(b.num_rows)], pa.int64()), pa.array(query, pa.bool_())], names=["node", "elements", "n", "query"])
            yield out.filter(pa.array(rest, pa.bool_()))

    rest = sets.join(left, F.col("node") == F.col("k")).select("node", "elements", "frequent").mapInArrow(judge, "node long, elements array<long>, n long, query boolean")
    rest = search.settle(search.labelled(rest, "node", "label"), "rest", frequent, sets)
    search.link(_blocks(rest), "rest", rest)

    ends = nodes.select("node", "first")
    links = search.links.join(ends.select(F.col("node").alias("a"), F.col("first").alias("u")), "a").join(ends.select(F.col("node").alias("b"), F.col("first").alias("v")), "b").select("u", "v")
    final = search.settle(components(links).withColumnRenamed("node", "head"), "components")
    heads = ends.join(final, F.col("first") == F.col("head"), "left").select(F.col("node").alias("k"), F.coalesce("component", "first").alias("component_id"))
    heads = search.settle(heads, "heads", nodes)
    out = named.join(heads, F.col("node") == F.col("k"), "left")
    own = F.when(F.col("n") == 0, F.col("doc_id")).when(F.col("doc_id").isNotNull(), F.col("component_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), own.alias("component_id"))


def drop_near_copies(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """The documents with the smallest id of their group, all columns as given; rows without id stay."""
    heads = jaccard_groups(docs, text, key).where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias("__head")).distinct()
    return docs.join(heads, docs[key] == heads["__head"], "left_semi").unionByName(docs.where(F.col(key).isNull()))
