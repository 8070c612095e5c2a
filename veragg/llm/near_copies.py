"""Near copies by SimHash and the Jaccard similarity of five-word shingles: the form of the operator that the pipeline uses.

At a similarity of 0.8 fingerprints of 64 bits differ in about ten; an index of segments that holds such pairs would have keys
of five or six bits, which a fixed part of all documents share. So the keys are shingles here: put the shingles of all documents
in one order; two sets of similarity 0.8 share a shingle among the first n - ceil(0.8 n) + 1 of each. Any order is right;
shingles that are frequent in a sample come last, so that keys stay rare. What shares a key is filtered as in simhash, by
fingerprints of 128 bits: their differences must pass the ring and then the full Hamming check, at a distance that all pairs of
similarity 0.8 keep but for one in a million, and of chance meetings one in a hundred thousand. What is left is compared exactly.

A document goes only if one that stays, of smaller id, is as near as the bound. Documents of equal shingle sets are one node. Of
the pairs that pass the filter a spanning forest leaves each group of nodes that share a key, so what is written is in proportion
to the nodes. Its components are told apart by the shingles of their nodes, each component whole, in order of id. Components
that no task should hold go another way: first the nodes that are least under all their keys, which stay for certain, are
compared with what shares a key with them, so that a large cluster of near copies is gone after a round or two; then the rest
is compared in pairs of blocks, and only near pairs leave a block.

What travels are keys and fingerprints, and the shingles of those documents only that have a partner whose fingerprint passes;
texts are joined with ids by broadcasts while these are few enough.

Defined cases. Texts without words have the empty set and are copies of each other. A text of no more words than a shingle
has one shingle. Of repeated rows with one id one stays. Rows without an id stay. Columns other than doc_id and text are not
looked at.
"""

from __future__ import annotations

import functools
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ensure_checkpoint_dir, offered, settle, shuffle_partitions, slices, tidy
from .simhash import BLOCK, components, in_blocks, majority

SHINGLE, SAMPLE, OFTEN, LATE, ROUNDS = 5, 4_000, 3, 65_536, 3
#: The bound as a fraction of whole numbers: 0.8.
OF, IN = 4, 5
#: Bits of a fingerprint, segments of the ring (a byte each), and bits in which near copies differ at most. By the binomial law 1.3
#: in a million pairs at the bound differ in more bits, and 1.3 in a hundred thousand pairs by chance in no more.
BITS, SEGMENTS, DISTANCE = 128, 16, 40
#: Nodes of a key that are compared together with those of other keys.
SMALL = 16


def shingles(text: bytes, size: int = SHINGLE) -> np.ndarray:
    """The different hashes of a text's shingles in ascending order."""
    words = text.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    joined, h = b" ".join(words), xxhash.xxh64_intdigest
    starts = [0, *(ends[: max(0, len(words) - size)] + 1).tolist()]
    stops = ends[min(size, len(words)) - 1 :].tolist()
    return np.unique(np.fromiter((h(joined[a:b], 42) for a, b in zip(starts, stops)), np.uint64, len(starts)))


def near(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sets have a Jaccard similarity of the bound or more; two empty ones have."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return IN * both >= OF * (len(a) + len(b) - both)


def prefix(found: np.ndarray, late: np.ndarray) -> np.ndarray:
    """The first shingles that a near copy must share: those in late (ascending) come after all others."""
    if not len(found):
        return found
    last = np.isin(found, late, assume_unique=True)
    ordered = np.concatenate([found[~last], found[last]])
    return ordered[: len(found) - -(-OF * len(found) // IN) + 1]


def print_of(found: np.ndarray) -> tuple[int, int]:
    """The fingerprint of a set, in two halves; the second half has the first's hashes mixed once more."""
    again = found ^ (found >> np.uint64(31))
    again = again * np.uint64(0x9E3779B97F4A7C15)
    again = (again ^ (again >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return majority(found), majority(again ^ (again >> np.uint64(32)))


def _digest(found: np.ndarray) -> bytes:
    return xxhash.xxh128_digest(found.tobytes())


def _texts(batch: pa.RecordBatch) -> Iterator[bytes]:
    kind = pa.binary() if batch.schema.field("text").type == pa.string() else pa.large_binary()
    return (t.as_py() or b"" for t in batch.column("text").cast(kind))


def frequent(docs: DataFrame) -> np.ndarray:
    """Shingles that several documents of a sample have; they only set the order, so the sample loses nothing."""
    n = docs.count()
    some = docs.where(F.pmod(F.xxhash64("doc_id", F.lit("sample")), F.lit(1 << 20)) < F.lit(min(1 << 20, (SAMPLE << 20) // max(n, 1))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            for t in _texts(batch):
                yield pa.RecordBatch.from_arrays([pa.array(shingles(t).view(np.int64))], ["k"])

    counts = some.select("doc_id", F.col("text").cast("string")).mapInArrow(tidy(run), "k long").groupBy("k").agg(F.count(F.lit(1)).alias("n"))
    rows = counts.where(F.col("n") >= OFTEN).orderBy(F.desc("n"), "k").limit(LATE).select("k").collect()
    return np.sort(np.array([r["k"] for r in rows], np.int64).view(np.uint64))


def prints(docs: DataFrame) -> DataFrame:
    """doc_id, set (a digest of the shingles), size, f and g (the halves of the fingerprint)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = [shingles(t) for t in _texts(batch)]
            halves = np.array([print_of(s) for s in found], np.uint64).reshape(-1, 2).view(np.int64)
            columns = [batch.column("doc_id"), pa.array([_digest(s) for s in found], pa.binary()), pa.array([len(s) for s in found], pa.int32()), pa.array(halves[:, 0]), pa.array(halves[:, 1])]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "set", "size", "f", "g"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(tidy(run), "doc_id long, set binary, size int, f long, g long")


def _of_nodes(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """id, set, size, f, g of the nodes, each with a text that has this set."""
    own = offered(nodes.select(*[F.col(c).alias(f"__{c}") for c in ("id", "set", "size", "f", "g")]))
    return docs.select("doc_id", F.col("text").cast("string").alias("text")).join(own, F.col("doc_id") == F.col("__id")).select(*[F.col(f"__{c}").alias(c) for c in ("id", "set", "size", "f", "g")], "text")


#: Bits of the bitmap of keys that several nodes have: 2 MB in the driver and every worker, whatever the number of keys.
KEY_BITS = 1 << 24


def shared_bits(often: DataFrame) -> np.ndarray:
    """The bitmap of the low bits of the keys of often (__k). It only spares rows; a full one would let all through."""
    low = F.col("__k").bitwiseAND(F.lit(KEY_BITS - 1))
    one = F.call_function("shiftleft", F.lit(1).cast("long"), (low % 64).cast("int"))
    words = often.groupBy(F.call_function("div", low, F.lit(64)).cast("int").alias("w")).agg(F.bit_or(one).alias("bits")).toArrow()
    out = np.zeros(KEY_BITS // 64, np.uint64)
    out[words.column("w").to_numpy().astype(np.int64)] = words.column("bits").to_numpy().astype(np.int64).view(np.uint64)
    return out


def index(docs: DataFrame, nodes: DataFrame, late: np.ndarray, keep: np.ndarray | None = None) -> DataFrame:
    """k, id, size, f, g: a row for each key of each node; with keep (shared_bits) only for keys that it may hold. A text whose set is
    not that of its node, as ids repeat, has none."""
    held = None if keep is None else docs.sparkSession.sparkContext.broadcast(keep)

    def kept(keys: np.ndarray) -> np.ndarray:
        if held is None:
            return keys
        at = keys & np.uint64(KEY_BITS - 1)
        return keys[(held.value[at >> np.uint64(6)] >> (at & np.uint64(63))) & np.uint64(1) == 1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = [shingles(t) for t in _texts(batch)]
            keys = [kept(prefix(s, late)) if _digest(s) == w.as_py() else s[:0] for s, w in zip(found, batch.column("set"))]
            at = pa.array(np.repeat(np.arange(len(keys)), [len(k) for k in keys]))
            flat = np.concatenate(keys).view(np.int64) if keys else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(flat), *[batch.column(c).take(at) for c in ("id", "size", "f", "g")]], ["k", "id", "size", "f", "g"])

    return _of_nodes(docs, nodes).mapInArrow(tidy(run), "k long, id long, size int, f long, g long")


def sets_of(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """id, found: the shingles of the nodes as bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = [shingles(t) for t in _texts(batch)]
            meant = pa.array([_digest(s) == w.as_py() for s, w in zip(found, batch.column("set"))], pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([s.tobytes() for s in found], pa.binary())], ["id", "found"]).filter(meant)

    return _of_nodes(docs, nodes).mapInArrow(tidy(run), "id long, found binary")


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Of the pairs a, b those whose sets (id, found) are near."""
    left = sets.select(F.col("id").alias("l"), F.col("found").alias("x"))
    right = sets.select(F.col("id").alias("r"), F.col("found").alias("y"))
    both = pairs.join(left, F.col("a") == F.col("l")).select("a", "b", "x").join(right, F.col("b") == F.col("r")).select("a", "b", "x", "y")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            x, y = batch.column("x"), batch.column("y")
            good = [near(np.frombuffer(p.as_py(), np.uint64), np.frombuffer(q.as_py(), np.uint64)) for p, q in zip(x, y)]
            yield batch.select(["a", "b"]).filter(pa.array(good, pa.bool_()))

    return both.mapInArrow(tidy(run), "a long, b long")


def _without(rows: DataFrame, column: str, gone: DataFrame) -> DataFrame:
    return rows.join(gone.select(F.col("id").alias("__gone")), F.col(column) == F.col("__gone"), "left_anti")


def _alike(a: str, b: str) -> Column:
    return (F.col(a) * IN >= F.col(b) * OF) & (F.col(b) * IN >= F.col(a) * OF)


def ring_passes(diff: np.ndarray) -> np.ndarray:
    """Whether differing bits (n x 2 halves of XORs) meet the pigeonring condition and then the Hamming check: from some segment
    on, every chain of segments keeps its budget."""
    counts = np.bitwise_count(np.ascontiguousarray(diff).view(np.uint8).reshape(len(diff), SEGMENTS))
    ok = np.zeros(len(diff), bool)
    for start in range(SEGMENTS):
        # Most pairs fail at the first segments of a chain, so the chain is followed for those that are left.
        left = np.flatnonzero(~ok & (counts[:, start] <= DISTANCE // SEGMENTS))
        chain = counts[left, start].astype(np.int16)
        for length in range(2, SEGMENTS + 1):
            if not len(left):
                break
            chain += counts[left, (start + length - 1) % SEGMENTS]
            good = chain <= length * DISTANCE // SEGMENTS
            left, chain = left[good], chain[good]
        ok[left] = True
    ok[ok] = counts[ok].sum(axis=1, dtype=np.int16) <= DISTANCE
    return ok


class Group:
    """Nodes that share keys, as arrays; the rows of one key stand together."""

    def __init__(self, ids: np.ndarray, sizes: np.ndarray, halves: np.ndarray) -> None:
        self.ids, self.sizes, self.halves = ids, sizes.astype(np.int64), halves

    def passing(self, p: np.ndarray, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of the places p, q those of different nodes of like size whose fingerprints pass."""
        a, b = self.sizes[p], self.sizes[q]
        alike = (self.ids[p] != self.ids[q]) & (IN * a >= OF * b) & (IN * b >= OF * a)
        p, q = p[alike], q[alike]
        good = ring_passes(self.halves[p] ^ self.halves[q])
        return p[good], q[good]


def _forest(group: Group, at: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """A spanning forest of the passing pairs of the places of one key. Each place is compared with those that are not reached yet,
    so a group of near copies takes one comparison with all."""
    left = at
    while len(left):
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            here = queue.pop()
            _, met = group.passing(np.full(len(left), here), left)
            if len(met):
                yield np.full(len(met), here), met
                queue.extend(met.tolist())
                left = left[~np.isin(left, met, assume_unique=True)]


def _by_key() -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Over batches sorted by (k, block): links through the passing pairs of each key's nodes. Keys of few nodes are compared
    together; the last key of a batch goes on in the next."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None
        for batch in _ended(batches):
            if batch is None:
                rows, last = held, True
                if rows is None:
                    return
            else:
                rows = [batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("k", "block", "id", "size", "f", "g")]
                rows = rows if held is None else [np.concatenate([h, r]) for h, r in zip(held, rows)]
                last = False
            k, block = rows[0], rows[1]
            ends = np.flatnonzero((k[1:] != k[:-1]) | (block[1:] != block[:-1])) + 1
            starts, stops = np.concatenate([[0], ends]), np.concatenate([ends, [len(k)]])
            if not last:
                held = [r[starts[-1] :].copy() for r in rows]
                starts, stops = starts[:-1], stops[:-1]
            group, sizes = Group(rows[2], rows[3], np.stack([rows[4], rows[5]], axis=1).view(np.uint64)), stops - starts
            few = np.flatnonzero((sizes > 1) & (sizes <= SMALL))
            for gap in range(1, int(sizes[few].max()) if len(few) else 0):
                deep = few[sizes[few] > gap]
                p = np.concatenate([np.arange(starts[i], stops[i] - gap) for i in deep]) if len(deep) < 32 else _spread(starts[deep], sizes[deep] - gap)
                p, q = group.passing(p, p + gap)
                if len(p):
                    yield _link_batch(group.ids[p], group.ids[q])
            for i in np.flatnonzero(sizes > SMALL):
                for p, q in _forest(group, np.arange(starts[i], stops[i])):
                    yield _link_batch(group.ids[p], group.ids[q])

    return run


def _spread(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """start, start + 1, ... of each run, sizes long."""
    total = np.concatenate([[0], np.cumsum(sizes)])
    return np.arange(total[-1]) + np.repeat(starts - total[:-1], sizes)


def _ended(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch | None]:
    """The batches that have rows, then None."""
    yield from (b for b in batches if b.num_rows)
    yield None


def _link_batch(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])


def met(shared: DataFrame, block: int = BLOCK) -> DataFrame:
    """a, b: links that join all nodes (k, id, size, f, g; n: nodes of the key) that share a key, are of like size and pass the ring and
    the Hamming check. Nodes of a key meet in blocks, so no key is one task's work, and chance meetings never become rows."""
    rows = in_blocks(shared.select("k", "id", "size", "f", "g", "n"), ("k",), "id", block).select("k", "block", "id", "size", "f", "g")
    return rows.mapInArrow(tidy(_by_key()), "a long, b long").distinct()


class Sets:
    """Sets of shingles as numbers, to count what one of them shares with all others at once."""

    def __init__(self, found: list[bytes]) -> None:
        parts = [np.frombuffer(x, np.uint64) for x in found]
        self.sizes = np.array([len(x) for x in parts], np.int64)
        names, self.codes = np.unique(np.concatenate(parts), return_inverse=True)
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.mark = np.zeros(len(names), bool)

    def near(self, i: int) -> np.ndarray:
        """Which sets are as near to set i as the bound."""
        own = self.codes[self.starts[i] : self.starts[i] + self.sizes[i]]
        self.mark[own] = True
        both = np.add.reduceat(self.mark[self.codes], self.starts, dtype=np.int64)
        self.mark[own] = False
        return IN * both >= OF * (self.sizes[i] + self.sizes - both)


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, list[bytes]]]:
    """ids in ascending order and their sets for each (root, block) of sorted batches; a group may span batches."""
    ids: list[int] = []
    found: list[bytes] = []
    held = None

    def group() -> tuple[np.ndarray, list[bytes]]:
        # A node of both blocks of a pair stands once.
        own, first = np.unique(np.array(ids, np.int64), return_index=True)
        return own, [found[i] for i in first]

    for batch in batches:
        for key, i, x in zip(zip(batch.column("root").to_pylist(), batch.column("block").to_pylist()), batch.column("id").to_pylist(), batch.column("found")):
            if key != held and ids:
                yield group()
                ids, found = [], []
            held = key
            ids.append(i)
            found.append(x.as_py())
    if ids:
        yield group()


def _whole_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of each whole component the ids that go."""
    for ids, found in _grouped(batches):
        sets, stays = Sets(found), np.ones(len(ids), bool)
        for i in range(len(ids)):
            if stays[i]:
                stays[i + 1 :] &= ~sets.near(i)[i + 1 :]
        yield pa.RecordBatch.from_arrays([pa.array(ids[~stays])], ["id"])


def _near_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The near pairs of each group."""
    for ids, found in _grouped(batches):
        sets = Sets(found)
        for i in range(len(ids)):
            b = ids[i + 1 :][sets.near(i)[i + 1 :]]
            if len(b):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(b), ids[i])), pa.array(b)], ["a", "b"])


def keys_of_several(shared: DataFrame) -> DataFrame:
    """__k, __n: the keys of more nodes than one, and of how many."""
    return shared.groupBy("k").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("k").alias("__k"), F.col("n").alias("__n"))


def counted(shared: DataFrame, often: DataFrame) -> DataFrame:
    """shared with n, the nodes of each key, without keys of one node. often is dealt evenly, so that AQE may split hot keys."""
    often = often.repartition(shuffle_partitions(shared.sparkSession))
    return shared.join(often, F.col("k") == F.col("__k")).select("k", "id", "size", "f", "g", F.col("__n").alias("n"))


def dropped(shared: DataFrame, sets: DataFrame, members: DataFrame, rounds: int = ROUNDS, block: int = BLOCK) -> DataFrame:
    """id: the nodes of large components that are near a node of smaller id that stays. shared: k, id, size, f, g for keys that nodes
    share; members: id and the root of its component."""
    out, parts = [], shuffle_partitions(shared.sparkSession)
    for _ in range(rounds):
        least = shared.groupBy("k").agg(F.min("id").alias("a"), F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("k").alias("kk"), "a").repartition(parts)
        met = settle(shared.join(least, F.col("k") == F.col("kk")).select("k", "id", "size", "f", "g", "a"))
        sure = settle(met.groupBy("id").agg(F.max(F.col("a") < F.col("id")).alias("later"), *[F.first(c).alias(f"s_{c}") for c in ("size", "f", "g")]).where("NOT later").drop("later"))
        pairs = met.where("a < id").select("a", F.col("id").alias("b"), "size", "f", "g").distinct().join(sure.withColumnRenamed("id", "s"), F.col("a") == F.col("s"))
        differing = F.bit_count(F.col("f").bitwiseXOR(F.col("s_f"))) + F.bit_count(F.col("g").bitwiseXOR(F.col("s_g")))
        gone = settle(verified(pairs.where(_alike("size", "s_size") & (differing <= DISTANCE)).select("a", "b"), sets).select(F.col("b").alias("id")).distinct())
        out.append(gone)
        shared = settle(_without(met.select("k", "id", "size", "f", "g"), "id", sure.select("id").unionByName(gone)))
    left = shared.select("id").distinct()
    rows = members.join(offered(left.withColumnRenamed("id", "m")), F.col("id") == F.col("m")).select("id", "root")
    counts = offered(rows.groupBy("root").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("root").alias("r"), "n"))
    blocks = rows.join(counts, F.col("root") == F.col("r")).select("root", "id", "n")
    carried = blocks.join(sets.withColumnRenamed("id", "s"), F.col("id") == F.col("s")).select("root", "id", "n", "found")
    edges = settle(in_blocks(carried, ("root",), "id", block).select("root", "block", "id", "found").mapInArrow(tidy(_near_pairs), "a long, b long").distinct())
    while not edges.isEmpty():
        # What is not near an undecided node of smaller id stays, and what is near it goes.
        sure = _without(edges, "a", edges.select(F.col("b").alias("id")).distinct())
        gone = settle(sure.select(F.col("b").alias("id")).distinct())
        out.append(gone)
        edges = settle(_without(_without(edges, "b", gone), "a", gone))
    return functools.reduce(DataFrame.unionByName, out)


def _written(df: DataFrame) -> DataFrame:
    """df on the shared folder, in the splits that it has."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def components_of(links: DataFrame) -> DataFrame:
    """id, root, n (nodes of the component) for the nodes of links a, b."""
    found = components(links)
    rows = found.unionByName(found.select(F.col("root").alias("v"), "root")).distinct().select(F.col("v").alias("id"), "root")
    counts = offered(rows.groupBy("root").agg(F.count(F.lit(1)).alias("n")).select(F.col("root").alias("r"), "n"))
    return rows.join(counts, F.col("root") == F.col("r")).select("id", "root", "n")


def representatives(docs: DataFrame, block: int = BLOCK) -> DataFrame:
    """docs without near copies of documents that stay, with their columns. Of repeated rows with one id one stays; rows
    without an id stay, as no id tells them apart. block: nodes of a component that one task may hold."""
    named = docs.where(F.col("doc_id").isNotNull())
    parts = shuffle_partitions(docs.sparkSession)
    late = frequent(named)
    # Of rows that share an id the one of the least set stands for it.
    found = settle(prints(named).groupBy("doc_id").agg(F.min(F.struct("set", "size", "f", "g")).alias("p"), F.count(F.lit(1)).alias("n")).select("doc_id", "p.*", "n"))
    nodes = settle(found.groupBy("set").agg(F.min("doc_id").alias("id"), *[F.first(c).alias(c) for c in ("size", "f", "g")]))
    often = settle(keys_of_several(index(named, nodes, late)))
    members = settle(components_of(met(counted(index(named, nodes, late, shared_bits(often)), often), block)))
    nearer = nodes.join(offered(members.select(F.col("id").alias("m"), "root", "n")), F.col("id") == F.col("m")).drop("m")
    sets = _written(sets_of(named, nearer))
    whole = members.where(F.col("n") <= block).select(F.col("id").alias("m"), "root")
    rows = sets.join(whole, F.col("id") == F.col("m")).select("root", F.lit(0).alias("block"), "id", "found")
    away = [rows.repartition(parts, "root").sortWithinPartitions("root").mapInArrow(tidy(_whole_groups), "id long")]
    large = nearer.where(F.col("n") > block)
    if not large.isEmpty():
        away.append(dropped(settle(index(named, large.drop("root", "n"), late)), sets, large.select("id", "root"), block=block))
    equal = nodes.select(F.col("set").alias("s"), "id").repartition(parts)
    copies = found.join(equal, F.col("set") == F.col("s")).where("doc_id <> id").select("doc_id")
    away = functools.reduce(DataFrame.unionByName, away)
    gone = offered(copies.unionByName(away.select(F.col("id").alias("doc_id"))).distinct().withColumnRenamed("doc_id", "__gone"))
    kept = docs.join(gone, F.col("doc_id") == F.col("__gone"), "left_anti")
    again = found.where("n > 1").select(F.col("doc_id").alias("__again"))
    if again.isEmpty():
        return kept
    again = offered(again)
    once = kept.join(again, F.col("doc_id") == F.col("__again"), "left_anti")
    return once.unionByName(kept.join(again, F.col("doc_id") == F.col("__again"), "left_semi").dropDuplicates(["doc_id"]))
