"""Near-duplicate documents by SimHash, with pigeonring filtering.

Each document gets a 64-bit fingerprint from the xxHash64 values of its shingles. Documents of equal fingerprint collapse
into one node, so copies cost nothing. Candidates are found on a ring: the fingerprint is cut into m segments, laid round a
ring. If two fingerprints differ in at most t bits, there is a start on the ring from which every chain of l consecutive
segments differs in at most l * t / m bits. So the first n segments of that chain agree in all but a few segments, and which
few these may be follows from the budgets. An index key is such a pattern at a start: the segments that must be equal. Pairs
whose chains break a budget share no key, so the ring prunes them before any comparison. m and n grow with the number of
nodes, so that chance meetings stay in proportion to the input. Pairs that share a key must then keep the budgets bit
by bit from some start; what does is compared in full.

Nodes of one key are compared in blocks by numpy; only a spanning forest of the links leaves a block, never all pairs. A key
with more nodes than a block holds is split into pairs of blocks, so no task sees an unbounded group. Components come from
rounds of least-neighbour contraction on checkpointed tables; nothing is collected.

Defined cases. Null and empty texts have fingerprint zero and are linked like any other. Null ids take part but never name
a component unless all ids of it are null. Repeated rows share fingerprint and component. Columns other than doc_id and text
are not looked at.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import settle, shuffle_partitions

BITS, DISTANCE, SHINGLE, BLOCK = 64, 4, 4, 2048


def fingerprint(text: bytes, size: int = SHINGLE) -> int:
    """A bit is set if it is set in over half of the shingles' hashes."""
    words = text.lower().split()
    if not words:
        return 0
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    joined = b" ".join(words)
    if len(words) <= size:
        hashes = [xxhash.xxh64_intdigest(joined, 42)]
    else:
        starts = [0, *(ends[: len(words) - size] + 1).tolist()]
        h = xxhash.xxh64_intdigest
        hashes = [h(joined[a:b], 42) for a, b in zip(starts, ends[size - 1 :].tolist())]
    return majority(np.array(hashes, dtype="<u8"))


def majority(hashes: np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    n, ones = len(hashes), np.zeros(BITS, np.int64)
    for at in range(0, n, 1 << 14):
        part = hashes[at : at + (1 << 14)].astype("<u8")
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, size: int = SHINGLE) -> DataFrame:
    """doc_id, fp (the 64 bits as a signed long) for each row of docs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("text").cast(pa.binary() if batch.schema.field("text").type == pa.string() else pa.large_binary())
            found = np.array([fingerprint(t.as_py() or b"", size) for t in texts], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(found.view(np.int64))], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, fp long")


def segment_widths(segments: int) -> list[int]:
    return [BITS // segments + (i < BITS % segments) for i in range(segments)]


@dataclass(frozen=True)
class Key:
    """An index key: the bits (mask) of the segments that must be equal, of a chain of segments from start."""

    start: int
    mask: int


@dataclass(frozen=True)
class Ring:
    """segments on the ring, chain: how many consecutive ones a key looks at."""

    segments: int
    chain: int
    distance: int = DISTANCE

    def budget(self, length: int) -> int:
        """The bits in which a viable chain of a length may differ."""
        return length * self.distance // self.segments

    def patterns(self) -> list[tuple[int, ...]]:
        """The sets of places in a chain that may differ while every beginning of the chain keeps its budget; as many places as
        the chain's budget, so that smaller sets are held by larger ones."""
        spare = self.budget(self.chain)
        return [w for w in itertools.combinations(range(self.chain), spare) if all(sum(p < n for p in w) <= self.budget(n) for n in range(1, self.chain + 1))]

    def keys(self) -> list[Key]:
        """All keys, each mask once."""
        widths = segment_widths(self.segments)
        at = np.cumsum([0, *widths]).tolist()
        whole = [((1 << w) - 1) << a for w, a in zip(widths, at)]
        found: dict[int, Key] = {}
        for start in range(self.segments):
            for pattern in self.patterns():
                mask = sum(whole[(start + i) % self.segments] for i in range(self.chain) if i not in pattern)
                found.setdefault(mask, Key(start, mask))
        return list(found.values())

    def chance(self, nodes: float) -> float:
        """How many nodes of a random kind a node meets by its keys."""
        return sum(nodes / 2.0 ** key.mask.bit_count() for key in self.keys())


def ring_for(nodes: int, distance: int = DISTANCE) -> Ring:
    """The ring with the fewest keys with which chance meetings are no more than a few for each node; past the range looked at,
    the one with the fewest meetings."""
    rings = [Ring(m, n, distance) for m in range(distance + 1, 13) for n in range(1, m + 1)]
    rated = [(len(r.keys()), r.chance(nodes), r) for r in rings]
    few = [x for x in rated if x[1] <= 8]
    return min(few, key=lambda x: x[:2])[2] if few else min(rated, key=lambda x: x[1])[2]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def ring_passes(diff: np.ndarray, segments: int, distance: int = DISTANCE) -> np.ndarray:
    """Whether differing bits (XOR of fingerprints) meet the pigeonring condition: the running sums of the segments' differences
    from some start never exceed the budgets."""
    counts, at = [], 0
    for w in segment_widths(segments):
        counts.append(np.bitwise_count((diff >> np.uint64(at)) & np.uint64((1 << w) - 1)))
        at += w
    ok = np.zeros(diff.shape, bool)
    for start in range(segments):
        chain = counts[start].copy()
        good = chain <= distance // segments
        for length in range(2, segments + 1):
            if not good.any():
                break
            chain += counts[(start + length - 1) % segments]
            good &= chain <= length * distance // segments
        ok |= good
    return ok


def links_between(a: np.ndarray, b: np.ndarray, segments: int, distance: int) -> tuple[np.ndarray, np.ndarray]:
    """Places in a and b of fingerprints within distance: candidates pass the ring, then the full check."""
    diff = a[:, None] ^ b[None, :]
    i, j = np.nonzero(ring_passes(diff, segments, distance))
    near = np.bitwise_count(diff[i, j]) <= distance
    return i[near], j[near]


def forest(n: int, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of the links i-j between n nodes, one chain through each component: as many links as join it, each node in two at most."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    order = np.lexsort((np.arange(n), label))
    same = label[order][1:] == label[order][:-1]
    return order[:-1][same], order[1:][same]


def _block_links(fps: np.ndarray, segments: int, distance: int) -> tuple[np.ndarray, np.ndarray]:
    """Chains through the components of fingerprints that share a key, in tiles of bounded size."""
    ii, jj = [], []
    step = 512
    for a in range(0, len(fps), step):
        for b in range(a, len(fps), step):
            i, j = links_between(fps[a : a + step], fps[b : b + step], segments, distance)
            ii.append(i + a)
            jj.append(j + b)
    i, j = np.concatenate(ii), np.concatenate(jj)
    apart = i < j
    x, y = forest(len(fps), i[apart], j[apart])
    return fps[x], fps[y]


def _sorted_links(segments: int, distance: int):
    """For Arrow batches sorted by (choice, key): links within each run of equal keys. A run may span batches."""

    def emit(x: np.ndarray, y: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)), pa.array(y.view(np.int64))], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        held_key: tuple | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in ("choice", "key", "block")])
            fps = batch.column("fp").to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            ends = np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1
            starts = np.concatenate([[0], ends])
            stops = np.concatenate([ends, [len(fps)]])
            first = tuple(keys[:, 0].tolist())
            if held_key is not None and first == held_key:
                held.append(fps[: stops[0]])
                # What is left starts at 0 again, so that places in fps and run numbers line up below.
                fps, starts, stops = fps[stops[0] :], starts[1:] - stops[0], stops[1:] - stops[0]
            if held_key is not None and (first != held_key or len(starts)):
                whole = np.unique(np.concatenate(held))
                if len(whole) > 1:
                    yield emit(*_block_links(whole, segments, distance))
                held, held_key = [], None
            if len(starts):
                sizes = stops - starts
                # The last run may go on in the next batch.
                held, held_key = [fps[starts[-1] :].copy()], tuple(keys[:, -1].tolist())
                body = sizes[:-1]
                small = np.flatnonzero((body > 1) & (body <= 16))
                if len(small):
                    run_of = np.repeat(np.arange(len(sizes)), sizes)
                    last = starts[-1]
                    for gap in range(1, int(body[small].max())):
                        same = (run_of[gap:last] == run_of[: last - gap]) & (sizes[run_of[gap:last]] <= 16)
                        d = fps[gap:last] ^ fps[: last - gap]
                        near = np.flatnonzero(same)
                        near = near[ring_passes(d[near], segments, distance)] if len(near) else near
                        near = near[(np.bitwise_count(d[near]) <= distance) & (d[near] != 0)]
                        if len(near):
                            yield emit(fps[near], fps[near + gap])
                for r in np.flatnonzero(body > 16):
                    x, y = _block_links(np.unique(fps[starts[r] : stops[r]]), segments, distance)
                    if len(x):
                        yield emit(x, y)
        if held_key is not None:
            whole = np.unique(np.concatenate(held))
            if len(whole) > 1:
                yield emit(*_block_links(whole, segments, distance))

    return run


def in_blocks(shared: DataFrame, keys: tuple[str, ...], node: str, block: int = BLOCK) -> DataFrame:
    """shared with block, dealt and sorted by (keys, block). n, the number of nodes of a key, must be a column. A key of many nodes
    is cut into blocks by hash, with a group for each pair of blocks; a node joins one group for each other block."""
    blocks = F.ceil(F.col("n") / F.lit(block)).cast("int")
    mine = F.pmod(F.xxhash64(node, F.lit("block")), blocks).cast("int")
    pairs = F.transform(F.sequence(F.lit(0), F.col("__blocks") - 1), lambda other: F.least(F.col("__mine"), other) * F.col("__blocks") + F.greatest(F.col("__mine"), other))
    rows = shared.withColumns({"__blocks": blocks, "__mine": mine}).withColumn("block", F.explode(pairs)).drop("n", "__blocks", "__mine")
    return rows.repartition(shuffle_partitions(shared.sparkSession), *keys, "block").sortWithinPartitions(*keys, "block")


def links(nodes: DataFrame, distance: int = DISTANCE, block: int = BLOCK, ring: Ring | None = None) -> DataFrame:
    """a, b: links that join all fingerprints (column fp, distinct) within distance into their components."""
    spark = nodes.sparkSession
    ring = ring or ring_for(nodes.count(), distance)
    m = ring.segments
    choices = F.array(*[F.struct(F.lit(i).alias("choice"), F.col("fp").bitwiseAND(F.lit(_signed(key.mask))).alias("key")) for i, key in enumerate(ring.keys())])
    keyed = nodes.select("fp", F.explode(choices).alias("c")).select("fp", "c.choice", "c.key")
    counts = keyed.groupBy("choice", "key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    met = counts.select(F.col("choice").alias("c"), F.col("key").alias("k"), "n").repartition(shuffle_partitions(spark))
    shared = keyed.join(met, (F.col("choice") == F.col("c")) & (F.col("key") == F.col("k"))).select("fp", "choice", "key", "n")
    dealt = in_blocks(shared, ("choice", "key"), "fp", block)
    return dealt.mapInArrow(_sorted_links(m, distance), "a long, b long").distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """v, root: the least node of each node's component, for nodes of edges (a, b: long). Each round points every node and
    its neighbours at the least node next to it (larger neighbours, then smaller ones); hubs are counted before shuffles and
    joined back, so no task holds a hub's neighbours."""
    spark = edges.sparkSession
    now = settle(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())

    def least_of(pairs: DataFrame) -> DataFrame:
        """pairs x, y: for each x the least of x and its ys, joined back to the pairs."""
        m = pairs.groupBy("x").agg(F.min("y").alias("y0")).select(F.col("x").alias("mx"), F.least("x", "y0").alias("m")).repartition(shuffle_partitions(spark))
        return pairs.join(m, F.col("x") == F.col("mx")).select("x", "y", "m")

    last = None
    for _ in range(rounds):
        both = now.select(F.col("u").alias("x"), F.col("v").alias("y")).unionByName(now.select(F.col("v").alias("x"), F.col("u").alias("y")))
        large = least_of(both).where("y > x").select(F.col("y").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        down = large.select(F.col("u").alias("x"), F.col("v").alias("y"))
        met = least_of(down)
        small = met.select(F.col("y").alias("u"), F.col("m").alias("v")).unionByName(met.select(F.col("x").alias("u"), F.col("m").alias("v"))).where("u <> v").distinct()
        now = settle(small)
        state = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
        if state == last or state["n"] == 0:
            return now.select(F.col("u").alias("v"), F.col("v").alias("root"))
        last = state
    raise RuntimeError(f"components did not settle in {rounds} rounds")


def grouped(docs: DataFrame, distance: int = DISTANCE, size: int = SHINGLE) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id: the least doc_id that links lead to, for each row of docs."""
    spark = docs.sparkSession
    prints = settle(fingerprints(docs, size))
    # A node is named by its least doc_id; one whose ids are all null takes no name, so nodes are joined by fingerprint.
    nodes = settle(prints.groupBy("fp").agg(F.min("doc_id").alias("least")))
    joined = components(links(nodes.select("fp"), distance))
    named = nodes.join(joined.repartition(shuffle_partitions(spark)), F.col("fp") == F.col("v"), "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    named = settle(named)
    ids = named.groupBy("root").agg(F.min("least").alias("component_id")).select(F.col("root").alias("r"), "component_id").repartition(shuffle_partitions(spark))
    final = named.join(ids, F.col("root") == F.col("r")).select(F.col("fp").alias("f"), "component_id").repartition(shuffle_partitions(spark))
    rows = prints.join(final, F.col("fp") == F.col("f"))
    return rows.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def representatives(docs: DataFrame, distance: int = DISTANCE, size: int = SHINGLE) -> DataFrame:
    """One document of each component, with the columns of docs: that of the least id. Of repeated rows with this id one
    stays; rows without an id stay, as no id tells them apart."""
    gone = grouped(docs.where(F.col("doc_id").isNotNull()), distance, size).where("doc_id <> component_id").select(F.col("doc_id").alias("__gone")).distinct().repartition(shuffle_partitions(docs.sparkSession))
    kept = docs.join(gone, F.col("doc_id") == F.col("__gone"), "left_anti")
    return kept.where(F.col("doc_id").isNotNull()).dropDuplicates(["doc_id"]).unionByName(kept.where(F.col("doc_id").isNull())).select(*docs.columns)

