"""SimHash fingerprints linked by BK-trees over shards that cannot miss a link.

Fingerprints are computed once per text; equal ones are grouped before
anything else, so a group of exact copies is one node however large it is.
Two fingerprints within ``radius`` bits agree on at least ``m - radius`` of any
``m`` blocks of their bits.  A shard is one choice of ``m - radius`` blocks
together with those blocks' value; each shard's fingerprints form a BK-tree
(children keyed by integer Hamming distance to their parent), a lookup follows
only edges within the radius, and a shard returns links to representatives, not
all pairs.  ``m`` follows the number of distinct fingerprints so that shards
stay small: this is what replaces broadcasting trees, whose size would grow
with the corpus.

A shard that is crowded all the same (many near copies of one text) is cheap,
because a subtree whose members are already linked to the asking fingerprint
is not searched again.

Edge cases: null or empty text, or one without a word, has fingerprint zero and
is linked like any other; texts shorter than a shingle hash their whole word
sequence; repeated rows and ids are kept, each row gets its component; rows with
a null id take part and are reported, with the smallest non-null id (null where
there is none); no rows give none; columns other than doc_id and text are ignored
(kept by :func:`keep_one_of_each`), whatever their names.

The pipeline's stage names a text by 64 bits of its normalised words: two different
texts of a corpus of n meet there, and count as copies, with a probability of n^2 in
2^65 (a thousandth for 2*10^8 texts).  Rows go by their id together with 64 bits of
id and text.
"""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import as_batch, cut_lineage, map_batches, mix, text_blocks, tidy
from widetrees.llm.components import components

SEED = 42


def shingle_hashes(text: bytes, size: int) -> np.ndarray:
    """XXH64 of every run of ``size`` words (repeats included), words joined by one blank."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    line, digest = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= size:
        return np.array([digest(line, SEED)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = [0, *(ends[:-1] + 1).tolist()]
    return np.array([digest(line[a:b], SEED) for a, b in zip(starts, ends[size - 1 :].tolist())], np.uint64)


def fingerprint(hashes: np.ndarray) -> int:
    """Bit i is set where over half of the hashes have it set."""
    if not len(hashes):
        return 0
    bits = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = np.unpackbits(hashes[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        bits += part.sum(axis=0, dtype=np.int64)
    return sum(1 << i for i in np.flatnonzero(2 * bits > len(hashes)).tolist())


def fingerprints(docs: DataFrame, size: int = 4) -> DataFrame:
    """doc_id and fp, the fingerprint as a signed 64-bit integer."""
    schema = pa.schema([("doc_id", pa.int64()), ("fp", pa.int64())])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        fps = [fingerprint(shingle_hashes(text, size)) for block in text_blocks(batch.column(1)) for text in _raw(block)]
        return as_batch({"doc_id": batch.column(0), "fp": pa.array(np.array(fps, np.uint64).view(np.int64))}, schema)

    return map_batches(docs.selectExpr("cast(doc_id as bigint) doc_id", "text"), kernel, "doc_id long, fp long")


def _raw(block) -> list[bytes]:
    raw, at = block.data.tobytes(), block.offsets
    return [raw[at[i] : at[i + 1]] for i in range(len(block))]


class LinkingBKTree:
    """A BK-tree that joins what it finds into sets while it is filled.

    ``add`` places one fingerprint and unites it with everything within the
    radius.  Each node remembers whether its whole subtree is one set, so that
    a lookup which already belongs to that set turns away at its top.
    """

    def __init__(self, radius: int, verify=None):
        self.radius, self.verify = radius, verify
        self.value: list[int] = []
        self.child: list[dict[int, int]] = []
        self.parent: list[int] = []
        self.up: list[int] = []
        self.pure: list[bool] = []

    def find(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    def add(self, fp: int) -> None:
        value, child, radius, find, up = self.value, self.child, self.radius, self.find, self.up
        me = len(value)
        value.append(fp)
        child.append({})
        up.append(me)
        self.parent.append(-1)
        self.pure.append(True)
        if me == 0:
            return
        stack = [0]
        while stack:
            i = stack.pop()
            if self.pure[i] and find(i) == find(me):
                continue
            d = (value[i] ^ fp).bit_count()
            if d <= radius:
                a, b = find(i), find(me)
                if a != b and (self.verify is None or self.verify(i, me)):
                    up[max(a, b)] = min(a, b)
            if child[i]:
                near = child[i]
                if len(near) > 2 * radius + 1:
                    stack.extend(near[e] for e in range(d - radius, d + radius + 1) if e in near)
                else:
                    stack.extend(j for e, j in near.items() if -radius <= e - d <= radius)
        i = 0
        while True:
            d = (value[i] ^ fp).bit_count()
            j = child[i].get(d)
            if j is None:
                child[i][d] = me
                self.parent[me] = i
                break
            i = j
        while i >= 0 and self.pure[i] and find(i) != find(me):
            self.pure[i] = False
            i = self.parent[i]

    def links(self) -> Iterator[tuple[int, int]]:
        """One link from each member to its set's first member."""
        for i in range(len(self.value)):
            r = self.find(i)
            if r != i:
                yield self.value[i], self.value[r]


def block_plan(distinct: int, radius: int = 4, want: int = 24) -> tuple[list[tuple[int, int]], int]:
    """Blocks (shift, width) of 64 bits, and how many of them a shard key joins.

    The smallest number of blocks for which random fingerprints put at most
    about ``want`` members in a shard.
    """
    for m in range(radius + 2, 2 * radius + 5):
        if distinct / 2.0 ** (64 * (m - radius) / m) <= want:
            break
    edge = [64 * i // m for i in range(m + 1)]
    return [(a, b - a) for a, b in zip(edge, edge[1:])], m - radius


def _shard_keys(fp: np.ndarray, plan) -> tuple[np.ndarray, np.ndarray]:
    blocks, joined = plan
    part = [(fp >> np.uint64(s)) & np.uint64((1 << w) - 1) for s, w in blocks]
    keys = []
    for k, chosen in enumerate(combinations(range(len(blocks)), joined)):
        key = np.full(len(fp), k, np.uint64)
        for b in chosen:
            key = (key << np.uint64(blocks[b][1])) | part[b]
        keys.append(key)
    return np.concatenate(keys), np.tile(fp, len(keys))


def link_fingerprints(distinct: DataFrame, radius: int = 4) -> DataFrame:
    """Links (u, v) that connect all ``fp`` of ``distinct`` within ``radius`` bits, directly or over others."""
    plan = block_plan(distinct.count(), radius)
    pair = pa.schema([("k", pa.int64()), ("fp", pa.int64())])
    link = pa.schema([("u", pa.int64()), ("v", pa.int64())])

    def spread(batch: pa.RecordBatch) -> pa.RecordBatch:
        keys, fps = _shard_keys(batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64), plan)
        return as_batch({"k": pa.array(keys.view(np.int64)), "fp": pa.array(fps.view(np.int64))}, pair)

    def trees(batches):
        key, tree = None, None
        us: list[int] = []
        vs: list[int] = []

        def close():
            for u, v in tree.links() if tree is not None and len(tree.value) > 1 else ():
                us.append(u)
                vs.append(v)

        for batch in batches:
            ks, fps = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            cuts = np.flatnonzero(np.diff(ks)) + 1
            for run in np.split(np.arange(len(ks)), cuts) if len(ks) else ():
                k = int(ks[run[0]])
                if k != key:
                    close()
                    key, tree = k, None
                if tree is None and len(run) == 1 and run[0] not in (0, len(ks) - 1):
                    continue
                tree = tree or LinkingBKTree(radius)
                for x in fps[run].view(np.uint64).tolist():
                    tree.add(x)
            if us:
                yield as_batch({"u": pa.array(np.array(us, np.uint64).view(np.int64)), "v": pa.array(np.array(vs, np.uint64).view(np.int64))}, link)
                us.clear()
                vs.clear()
        close()
        if us:
            yield as_batch({"u": pa.array(np.array(us, np.uint64).view(np.int64)), "v": pa.array(np.array(vs, np.uint64).view(np.int64))}, link)

    keyed = map_batches(distinct.select("fp"), spread, "k long, fp long")
    # A shard lies in one task as one sorted run; shards are small by the block plan.
    placed = keyed.repartition("k").sortWithinPartitions("k")
    return placed.mapInArrow(tidy(trees), "u long, v long").distinct()


@dataclass(frozen=True)
class SimilarParams:
    """Near copies by shingle similarity: SimHash BK-trees over shards of a shared least shingle.

    Sketches only discard pairs estimated below ``distant``, six standard errors
    under ``similarity``; every link is verified on the shingle sets.  Distinct
    shingles of similarity 0.8 give fingerprints 9.7 bits apart (standard
    deviation 2.9); beyond ``radius`` was one pair in 20,000 in the worst case
    (four of five shingles shared), none of 3,000 to 20,000 in longer texts.
    """

    size: int = 5
    similarity: float = 0.8
    distant: float = 0.65
    radius: int = 24
    keys: int = 9
    crowd: int = 512


_ODD = np.random.default_rng(71).integers(1, 2**62, (2, 64), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BINS = 256


def sketch(hashes: np.ndarray) -> bytes:
    """One byte for the least hash of each of 256 ranges, 0 where a range has none."""
    out = np.zeros(BINS, np.uint8)
    u = np.unique(mix(hashes))
    bins, at = np.unique(u >> np.uint64(56), return_index=True)
    out[bins.astype(np.int64)] = 1 + (u[at] >> np.uint64(40)) % np.uint64(255)
    return out.tobytes()


def least_shingles(hashes: np.ndarray, keys: int) -> list[int]:
    return [int(mix((hashes ^ _ODD[0, i]) * _ODD[1, i]).min()) for i in range(keys)] if len(hashes) else []


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    """Estimated Jaccard similarity of two sketches."""
    union = ((a | b) != 0).sum()
    return float(((a == b) & (a != 0)).sum() / union) if union else 1.0


def jaccard_reaches(a: np.ndarray, b: np.ndarray, least: float) -> bool:
    """Whether two sorted sets of hashes have at least that Jaccard similarity, exactly."""
    if min(len(a), len(b)) < least * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both >= least * (len(a) + len(b) - both)


class SetStore:
    """Hash sets of one group, in a temporary file once they exceed ``limit`` bytes."""

    def __init__(self, limit: int = 64 << 20):
        self.file, self.at = tempfile.SpooledTemporaryFile(max_size=limit), [0]

    def append(self, raw: bytes) -> None:
        self.file.seek(self.at[-1])
        self.file.write(raw)
        self.at.append(self.at[-1] + len(raw))

    def __getitem__(self, i: int) -> np.ndarray:
        self.file.seek(self.at[i])
        return np.frombuffer(self.file.read(self.at[i + 1] - self.at[i]), np.uint64)

    def close(self) -> None:
        self.file.close()


def similar_nodes(docs: DataFrame, p: SimilarParams) -> DataFrame:
    """doc_id, row_key (of id and text), node (of the normalised text), fp, sketch, least shingles."""
    schema = pa.schema([("doc_id", pa.int64()), ("row_key", pa.int64()), ("node", pa.int64()), ("fp", pa.int64()), ("sketch", pa.binary()), ("least", pa.list_(pa.int64()))])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        node, fps, sketches, least = [], [], [], []
        for block in text_blocks(batch.column(2)):
            for text in _raw(block):
                h = shingle_hashes(text, p.size)
                node.append(xxhash.xxh64_intdigest(b" ".join(text.lower().split()), SEED))
                fps.append(fingerprint(np.unique(h)))
                sketches.append(sketch(h))
                least.append(np.array(least_shingles(h, p.keys), np.uint64).view(np.int64))
        signed = lambda x: pa.array(np.array(x, np.uint64).view(np.int64))
        return as_batch({"doc_id": batch.column(0), "row_key": batch.column(1), "node": signed(node), "fp": signed(fps), "sketch": sketches, "least": least}, schema)

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("doc_id", "text").alias("row_key"), "text")
    return map_batches(source, kernel, "doc_id long, row_key long, node long, fp long, sketch binary, least array<long>")


def _crowded(keyed: DataFrame, p: SimilarParams) -> DataFrame:
    return keyed.groupBy("k").count().where(F.col("count") > p.crowd).select("k")


def _grouped(rows: DataFrame, schema: pa.Schema, ddl: str, open_group) -> DataFrame:
    """Feed each run of equal ``k`` (first column) to ``open_group(k)``: ``add(*row)``, then ``rows()``, then ``close()``."""

    def run(batches):
        key, group, out = None, None, []

        def flush():
            done = as_batch({n: [r[i] for r in out] for i, n in enumerate(schema.names)}, schema)
            out.clear()
            return done

        try:
            for batch in batches:
                for k, *row in zip(*(c.to_pylist() for c in batch.columns)):
                    if group is None or k != key:
                        if group is not None:
                            out.extend(group.rows())
                            group.close()
                        key, group = k, open_group(k)
                    group.add(*row)
                if out:
                    yield flush()
            if group is not None:
                out.extend(group.rows())
            if out:
                yield flush()
        finally:
            if group is not None:
                group.close()

    # A group lies in one task as one sorted run.
    return rows.repartition("k").sortWithinPartitions("k").mapInArrow(tidy(run), ddl)


class _Close:
    """Members of a shard that the sketches do not tell apart: rows (shard, first member, member)."""

    def __init__(self, k: int, p: SimilarParams):
        self.k, self.names, self.marks = k, [], []
        self.tree = LinkingBKTree(p.radius, lambda a, b: similarity(self.marks[a], self.marks[b]) >= p.distant)

    def add(self, node: int, fp: int, mark: bytes) -> None:
        self.names.append(node)
        self.marks.append(np.frombuffer(mark, np.uint8))
        self.tree.add(fp & (2**64 - 1))

    def rows(self) -> Iterator[tuple[int, int, int]]:
        roots = [self.tree.find(i) for i in range(len(self.names))]
        many = {r for i, r in enumerate(roots) if i != r}
        return ((self.k, self.names[r], name) for r, name in zip(roots, self.names) if r in many)

    def close(self) -> None:
        pass


class _Exact:
    """Members of a close group, linked where their shingle sets are similar: rows (u, v)."""

    def __init__(self, p: SimilarParams):
        self.names, self.marks, self.sets, self.p = [], [], SetStore(), p
        self.tree = LinkingBKTree(p.radius, self.same)

    def same(self, a: int, b: int) -> bool:
        return similarity(self.marks[a], self.marks[b]) >= self.p.distant and jaccard_reaches(self.sets[a], self.sets[b], self.p.similarity)

    def add(self, node: int, fp: int, shingles: bytes) -> None:
        self.names.append(node)
        self.marks.append(np.frombuffer(sketch(np.frombuffer(shingles, np.uint64)), np.uint8))
        self.sets.append(shingles)
        self.tree.add(fp & (2**64 - 1))

    def rows(self) -> Iterator[tuple[int, int]]:
        roots = (self.tree.find(i) for i in range(len(self.names)))
        return ((self.names[i], self.names[r]) for i, r in enumerate(roots) if i != r)

    def close(self) -> None:
        self.sets.close()


def close_groups(nodes: DataFrame, p: SimilarParams) -> DataFrame:
    """k (a group) and node: groups of a shard that hold every pair not told apart by sketches; equal groups once.

    A shard is the value of one least shingle, which two texts share with a
    probability equal to their similarity.  A crowded shard is cut by the other
    crowded least shingles of each member: a pair that also shares a calm one
    meets there.  So a pair of similarity s is missed with a probability of at
    most (1 - s)^K + K s (1 - s)^(K - 1), were all its shards crowded, and
    (1 - s)^K if none is; for K = 9 keys and s = 0.8 that is 2e-5 and 5e-7.
    """
    schema = pa.schema([("k", pa.int64()), ("first", pa.int64()), ("node", pa.int64())])
    each = nodes.select("node", "fp", "sketch", F.posexplode("least").alias("i", "m")).withColumn("k", F.xxhash64("i", "m"))
    crowded = cut_lineage(_crowded(each.select("k"), p))
    calm = each.join(crowded, "k", "left_anti").select("k", "node", "fp", "sketch")
    busy = each.join(crowded, "k", "left_semi").groupBy("node").agg(F.first("fp").alias("fp"), F.first("sketch").alias("sketch"), F.sort_array(F.collect_list("k")).alias("ks"))
    busy = busy.select("node", "fp", "sketch", "ks", F.posexplode("ks").alias("i", "k0")).select("node", "fp", "sketch", "k0", F.explode(F.expr("slice(ks, i + 2, size(ks))")).alias("k1"))
    busy = busy.select(F.xxhash64("k0", "k1").alias("k"), "node", "fp", "sketch")
    found = _grouped(calm.unionByName(busy), schema, "k long, first long, node long", lambda k: _Close(k, p))
    found = cut_lineage(found.select(F.xxhash64("k", "first").alias("k"), "node"))
    one = found.groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.min("node").alias("least"), F.bit_xor(F.xxhash64("node")).alias("all")).groupBy("n", "least", "all").agg(F.min("k").alias("k"))
    return found.join(one.select("k"), "k", "left_semi")


def shingle_sets(docs: DataFrame, wanted: DataFrame, p: SimilarParams) -> DataFrame:
    """``wanted`` (row_key, node, ks) with fp and the sorted distinct shingle hashes of the row's text."""
    schema = pa.schema([("node", pa.int64()), ("ks", pa.list_(pa.int64())), ("fp", pa.int64()), ("shingles", pa.binary())])

    def run(batches):
        for batch in batches:
            for block in text_blocks(batch.column(2)):
                hashes = [np.unique(shingle_hashes(text, p.size)) for text in _raw(block)]
                fps = pa.array(np.array([fingerprint(h) for h in hashes], np.uint64).view(np.int64))
                part = batch.slice(block.first, len(block))
                yield as_batch({"node": part.column(0), "ks": part.column(1).cast(schema.field("ks").type), "fp": fps, "shingles": [h.tobytes() for h in hashes]}, schema)

    if wanted.count() <= SENT_KEYS:
        wanted = F.broadcast(wanted)
    texts = docs.select(F.xxhash64(F.col("doc_id"), F.col("text")).alias("row_key"), "text").join(wanted, "row_key").dropDuplicates(["row_key"])
    return texts.select("node", "ks", "text").mapInArrow(tidy(run), "node long, ks array<long>, fp long, shingles binary")


def link_similar(docs: DataFrame, nodes: DataFrame, p: SimilarParams) -> DataFrame:
    """Links (u, v) between nodes of one group; ``nodes`` has a row per node, one of ``docs``."""
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])
    groups = close_groups(nodes, p).groupBy("node").agg(F.collect_list("k").alias("ks"))
    wanted = cut_lineage(nodes.select("row_key", "node").join(groups, "node").select("row_key", "node", "ks"))
    sets = shingle_sets(docs, wanted, p).select(F.explode("ks").alias("k"), "node", "fp", "shingles")
    return _grouped(sets, schema, "u long, v long", lambda k: _Exact(p)).distinct()


def similar_components(docs: DataFrame, p: SimilarParams = SimilarParams()) -> DataFrame:
    """doc_id, row_key, component_id for every row; component_id is the smallest id of the group."""
    printed = cut_lineage(similar_nodes(docs, p))
    distinct = printed.dropDuplicates(["node"])
    roots = components(link_similar(docs, distinct, p))
    placed = printed.groupBy("node").agg(F.min("doc_id").alias("least_id"))
    placed = placed.join(roots, "node", "left").select("node", "least_id", F.coalesce("root", "node").alias("root"))
    named = placed.groupBy("root").agg(F.min("least_id").alias("component_id"))
    return printed.select("doc_id", "row_key", "node").join(placed.join(named, "root").select("node", "component_id"), "node").select("doc_id", "row_key", "component_id")


#: Row keys up to this number are sent to every task (some tens of MB), more are joined by a shuffle.
SENT_KEYS = 1_000_000


def keep_one_of_each(docs: DataFrame, p: SimilarParams = SimilarParams()) -> DataFrame:
    """``docs`` with one row of each group of near copies: that of the smallest id.

    Of rows that share this id, the one of the least hash of id and text stays;
    of rows that are equal in both, the first met.
    """
    groups = cut_lineage(similar_components(docs, p))
    gone = groups.where(~F.col("doc_id").eqNullSafe(F.col("component_id"))).select("doc_id", "row_key").distinct()
    # Rows that share id and text, or id and group, are told apart by nothing: one of them stays.
    twice = groups.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).groupBy("component_id").agg(F.count(F.lit(1)).alias("n"), F.min("row_key").alias("stays"))
    twice = cut_lineage(groups.join(twice.where("n > 1"), groups.component_id.eqNullSafe(twice.component_id)).select("doc_id", "row_key", "stays").distinct())
    key, row = (next(n for n in (c + "_" * k for k in range(len(docs.columns) + 1)) if n not in docs.columns) for c in ("id_key", "row_key"))
    keyed = docs.withColumn(key, F.col("doc_id").cast("long")).withColumn(row, F.xxhash64("doc_id", "text"))
    same = lambda other: keyed[key].eqNullSafe(other.doc_id) & (keyed[row] == other.row_key)
    if twice.limit(1).count():
        gone = gone.union(twice.where("row_key <> stays").select("doc_id", "row_key")).distinct()
        again = twice.where("row_key = stays").select("doc_id", "row_key").distinct()
        single = keyed.join(again, same(again), "left_anti")
        keyed = single.unionByName(keyed.join(again, same(again), "left_semi").dropDuplicates([key, row]))
    gone = cut_lineage(gone)
    if gone.count() <= SENT_KEYS:
        gone = F.broadcast(gone)
    return keyed.join(gone, keyed[key].eqNullSafe(gone.doc_id) & (keyed[row] == gone.row_key), "left_anti").select(*docs.columns)


def near_duplicate_components(docs: DataFrame, size: int = 4, radius: int = 4) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id, n_component for every row."""
    printed = cut_lineage(fingerprints(docs, size))
    distinct = cut_lineage(printed.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("n")))
    roots = components(link_fingerprints(distinct, radius))
    placed = distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "least", "n", F.coalesce("root", "fp").alias("root"))
    named = placed.groupBy("root").agg(F.min("least").alias("component_id"), F.sum("n").alias("n_component"))
    by_fp = placed.select("fp", "root").join(named, "root").select("fp", "component_id", "n_component")
    return printed.join(by_fp, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "n_component")
