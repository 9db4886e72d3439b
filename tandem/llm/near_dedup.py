"""Operator 1: near-duplicate groups by a chosen-path set similarity join.

A document's set is its distinct 5-word shingles. Equal sets are collapsed to
one representative first, so thousands of copies cost one row. Then independent
trees branch the representatives: at a node, each one follows the minwise
tokens (its MinHash values) at the coordinates which that node selects, so two
documents with Jaccard J share a branch with probability J. Nodes of one member
die, small nodes are compared exhaustively, larger ones are branched again.

Only groups are asked for, so no node ever emits all its pairs: the members of
a node are first compared with its leader, the links are confirmed on full sets,
and a node whose members are one component by now is finished. What is left
between different components is compared exhaustively, all levels at once, in
small nodes, and in blocks in nodes that stay crowded at the last level; so no
candidate is capped.
A comparison of a node yields a link only where it joins two components.

Recall. With 8 trees of 2 root branches a pair at exactly 0.75 misses every
root node with probability 0.25**16 (2e-10); of those it meets in, it survives a
further branching, which only nodes of over 2048 undergo, with probability 0.81.
A pair is skipped unconfirmed if its 128-value sketch estimates less than 0.58,
4.4 standard deviations below.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tandem.llm.common import WordHasher, mix64, released, shingle_sets, table, text_slices
from tandem.operators.components import connected_components, local_stars
from tandem.sources.scratch import Scratch

COORDINATES = 128
TREES = 8
ROOT_BRANCHES = 2
LEVELS = 6
SMALL = 2048
SKETCH_MIN = 0.58
_U64 = np.uint64


def _minhash(sets: list[np.ndarray]) -> np.ndarray:
    """(rows, COORDINATES) minima of seeded linear maps of 32-bit shingle hashes."""
    rng = np.random.default_rng(7)
    a = rng.integers(0, 1 << 31, COORDINATES, dtype=np.int64).astype(np.uint32) * np.uint32(2) + np.uint32(1)
    b = rng.integers(0, 1 << 32, COORDINATES, dtype=np.int64).astype(np.uint32)
    out = np.empty((len(sets), COORDINATES), np.uint32)
    at, last = 0, len(sets)
    while at < last:  # parts whose arrays stay in the processor's cache
        stop, size = at, 0
        while stop < last and (stop == at or size + len(sets[stop]) <= 1 << 16):
            size += len(sets[stop])
            stop += 1
        x = (np.concatenate(sets[at:stop]) >> _U64(32)).astype(np.uint32)
        starts = np.concatenate([[0], np.cumsum([len(s) for s in sets[at:stop]])[:-1]])
        for k in range(COORDINATES):
            out[at:stop, k] = np.minimum.reduceat(x * a[k] + b[k], starts)
        at = stop
    return out


def _signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    hasher = WordHasher()
    for batch in batches:
        ids, texts = batch.column(0), batch.column(1)
        for i, j, buf, offsets in text_slices(texts):
            sets = shingle_sets(hasher, buf, offsets)
            full = [k for k, s in enumerate(sets) if len(s)]
            signature = _minhash([sets[k] for k in full]) if full else np.empty((0, COORDINATES), np.uint32)
            keys: list = [None] * len(sets)
            sig: list = [None] * len(sets)
            sketch: list = [None] * len(sets)
            for row, k in enumerate(full):
                keys[k] = hashlib.blake2b(sets[k].tobytes(), digest_size=16).digest()
                sig[k] = signature[row].tobytes()
                sketch[k] = (signature[row] >> np.uint32(8)).astype(np.uint8).tobytes()
            yield pa.RecordBatch.from_arrays(
                [ids.slice(i, j - i), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys, pa.binary()), pa.array(sig, pa.binary()), pa.array(sketch, pa.binary())],
                names=["doc_id", "n_shingles", "set_key", "sig", "sketch"],
            )


def signatures(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, set_key, sig, sketch) of (doc_id long, text)."""
    return docs.mapInArrow(released(_signatures), "doc_id long, n_shingles long, set_key binary, sig binary, sketch binary")


def _unpack(column: pa.Array, dtype, width: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype).reshape(-1, width)


def _children(parent: np.ndarray, sig: np.ndarray, chosen: list[np.ndarray]) -> list[np.ndarray]:
    rows = np.arange(len(parent))
    return [mix64(parent ^ mix64((c.astype(_U64) << _U64(32)) | sig[rows, c].astype(_U64))).view(np.int64) for c in chosen]


def _root_nodes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        sig = _unpack(batch.column("sig"), np.uint32, COORDINATES)
        rep = batch.column("rep").to_numpy()
        out = []
        for tree in range(TREES):
            root = np.full(len(rep), mix64(np.array([tree + 1], _U64))[0], _U64)
            out += _children(root, sig, [np.full(len(rep), tree * ROOT_BRANCHES + k) for k in range(ROOT_BRANCHES)])
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out)), pa.array(np.tile(rep, len(out)))], names=["node", "rep"])


def _branch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Children of crowded nodes: each node selects one coordinate, every third
    node two, so that a pair at the threshold has one common child on average."""
    for batch in batches:
        sig = _unpack(batch.column("sig"), np.uint32, COORDINATES)
        rep = batch.column("rep").to_numpy()
        node = batch.column("node").to_numpy().view(_U64)
        first = (mix64(node + _U64(11)) % _U64(COORDINATES)).astype(np.int64)
        step = (mix64(node + _U64(13)) % _U64(COORDINATES - 1)).astype(np.int64) + 1
        twice = mix64(node + _U64(17)) % _U64(3) == 0
        one = _children(node, sig, [first])[0]
        two = _children(node[twice], sig[twice], [((first + step) % COORDINATES)[twice]])[0]
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([one, two])), pa.array(np.concatenate([rep, rep[twice]]))], names=["node", "rep"])


def _estimate(equal: np.ndarray, n_i: np.ndarray, n_j: np.ndarray) -> np.ndarray:
    """Similarity by the number of equal bytes of two sketches; -1 where the sizes
    of the sets rule a link out."""
    estimate = (equal / COORDINATES - 1 / 256) / (1 - 1 / 256)
    return np.where(100 * np.minimum(n_i, n_j) >= 75 * np.maximum(n_i, n_j), estimate, -1.0)


def _similar(sketch: np.ndarray, n: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    equal = (sketch[i] == sketch[j]).view(np.uint8).sum(1, dtype=np.uint8)
    return _estimate(equal, n[i], n[j])


_PAIRS = 1 << 16
#: Nodes up to this size compare all their pairs in common passes.
_FEW = 48


def _tied_pairs(starts: np.ndarray, ends: np.ndarray, comp: np.ndarray, n: np.ndarray, sketch: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of members of a node whose sketches look similar, across components.
    Only they can add a link. The members of a node stand at [start, end)."""
    found: list[tuple[np.ndarray, np.ndarray]] = []

    def look(i: np.ndarray, j: np.ndarray) -> None:
        apart = comp[i] != comp[j]
        i, j = i[apart], j[apart]
        for at in range(0, len(i), _PAIRS):
            x, y = i[at : at + _PAIRS], j[at : at + _PAIRS]
            near = _similar(sketch, n, x, y) >= SKETCH_MIN
            found.append((x[near], y[near]))

    size = ends - starts
    for m in np.unique(size[(size > 1) & (size <= _FEW)]).tolist():
        i, j = np.triu_indices(m, 1)
        some = starts[size == m]
        step = max(1, _PAIRS * 4 // len(i))
        for at in range(0, len(some), step):
            first = some[at : at + step, None]
            look((first + i).ravel(), (first + j).ravel())
    for s, e in zip(starts[size > _FEW].tolist(), ends[size > _FEW].tolist(), strict=True):
        names, counts = np.unique(comp[s:e], return_counts=True)
        across = np.ascontiguousarray(sketch[s:e].T)  # by coordinate: one pass of long rows for each member
        for i in np.flatnonzero(comp[s:e] != names[counts.argmax()]):  # the largest component's own pairs add nothing
            equal = (across == across[:, i : i + 1]).view(np.uint8).sum(0, dtype=np.uint8)
            near = np.flatnonzero((_estimate(equal, n[s:e], n[s + i]) >= SKETCH_MIN) & (comp[s:e] != comp[s + i])) + s
            found.append((np.full(len(near), s + i), near))
    if not found:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    return np.concatenate([x for x, _ in found]), np.concatenate([y for _, y in found])


def _clusters(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (cluster, rep, comp): members of a node that similar pairs connect. A
    cluster is named by its members, so one that several nodes hold is compared
    once."""
    for batch in batches:
        lists = batch.column("members")
        ends = np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64))
        flat = lists.flatten()
        rep, comp, n = (flat.field(k).to_numpy(zero_copy_only=False) for k in ("rep", "comp", "n"))
        x, y = _tied_pairs(np.append(0, ends[:-1]), ends, comp, n, _unpack(flat.field("sketch"), np.uint8, COORDINATES))
        place, first = local_stars(x, y)
        roots = np.unique(first)
        place, first = np.concatenate([roots, place]), np.concatenate([roots, first])
        order = np.lexsort((rep[place], first))
        place, first = place[order], first[order]
        reps = rep[place].astype(np.int64)
        cuts = np.flatnonzero(np.append(True, first[1:] != first[:-1])) if len(first) else np.empty(0, np.int64)
        names = [int.from_bytes(hashlib.blake2b(r.tobytes(), digest_size=8).digest(), "little", signed=True) for r in np.split(reps, cuts[1:])] if len(cuts) else []
        cluster = np.repeat(np.array(names, np.int64), np.diff(np.append(cuts, len(reps))))
        yield pa.RecordBatch.from_arrays([pa.array(cluster, pa.int64()), pa.array(reps, pa.int64()), pa.array(comp[place].astype(np.int64), pa.int64())], names=["cluster", "rep", "comp"])


_COLUMNS = 1024
_ROWS = 256


def exact_links(rep: list[int], comp: list[int], sets: list[np.ndarray]) -> list[tuple[int, int]]:
    """Links between components of a cluster, on full sets; each joins two parts
    that were apart. Shared elements are counted by products of 0/1 matrices, of
    the members outside the largest component with all."""
    size = np.array([len(s) for s in sets])
    comp_of = np.array(comp)
    names, counts = np.unique(comp_of, return_counts=True)
    rows = np.flatnonzero(comp_of != names[counts.argmax()])
    flat = np.concatenate(sets)
    _, code, often = np.unique(flat, return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(sets)), size)
    shared = often > 1
    dense = np.cumsum(shared) - 1
    keep = shared[code]
    code, owner = dense[code[keep]], owner[keep]
    both = np.zeros((len(rows), len(sets)), np.float32)
    order = np.argsort(code, kind="stable")
    code, owner = code[order], owner[order]
    for first in range(0, int(shared.sum()), _COLUMNS):
        a, b = np.searchsorted(code, [first, first + _COLUMNS])
        x = np.zeros((len(sets), _COLUMNS), np.float32)
        x[owner[a:b], code[a:b] - first] = 1
        both += x[rows] @ x.T
    up = {c: c for c in names.tolist()}

    def find(c):
        while up[c] != c:
            up[c] = up[up[c]]
            c = up[c]
        return c

    out = []
    for at in range(0, len(rows), _ROWS):  # in blocks: the masks stay small
        some, shared_with = rows[at : at + _ROWS], both[at : at + _ROWS]
        union = (size[some][:, None] + size[None, :]).astype(np.float32) - shared_with
        linked = (100 * shared_with >= 75 * union) & (comp_of[some][:, None] != comp_of[None, :])
        for i in range(len(some)):
            for j in np.flatnonzero(linked[i]).tolist():
                x, y = find(comp[some[i]]), find(comp[j])
                if x != y:
                    up[max(x, y)] = min(x, y)
                    out.append((min(rep[some[i]], rep[j]), max(rep[some[i]], rep[j])))
    return out


def _compare_clusters(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by cluster; only the sets of one cluster are held."""
    hasher = WordHasher()
    now, rep, comp, sets = None, [], [], []
    found: list[tuple[int, int]] = []

    def close() -> None:
        if len(set(comp)) > 1:
            found.extend(exact_links(rep, comp, sets))

    for batch in batches:
        names, reps, comps = (batch.column(k).to_pylist() for k in ("cluster", "rep", "comp"))
        for i, _, buf, offsets in text_slices(batch.column("text")):
            for k, s in enumerate(shingle_sets(hasher, buf, offsets)):
                if names[i + k] != now:
                    close()
                    now, rep, comp, sets = names[i + k], [], [], []
                if len(s):
                    rep.append(reps[i + k])
                    comp.append(comps[i + k])
                    sets.append(s)
    close()
    yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in found], pa.int64()), pa.array([y for _, y in found], pa.int64())], names=["a", "b"])


def _compare_leaders(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by leader and chunk, the leader's own text (or texts, if
    its id has several) before those of its members; only the leader's sets are held."""
    hasher = WordHasher()
    now, leading = None, []
    for batch in batches:
        keys = list(zip(batch.column("leader").to_pylist(), batch.column("chunk").to_pylist(), strict=True))
        who, member = batch.column("who").to_pylist(), batch.column("member").to_pylist()
        a, b = [], []
        for i, _, buf, offsets in text_slices(batch.column("text")):
            for k, s in enumerate(shingle_sets(hasher, buf, offsets), i):
                if keys[k] != now:
                    now, leading = keys[k], []
                if not member[k]:
                    leading.append(s)
                elif any(_linked(s, t) for t in leading):
                    a.append(now[0])
                    b.append(who[k])
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


def _linked(x: np.ndarray, y: np.ndarray) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both > 0 and 100 * both >= 75 * (len(x) + len(y) - both)


_SLOTS = 1 << 23


def only_ids(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of docs whose id may be in ids: a one-hash Bloom filter of fixed size
    (2**23 bits, 1 MB broadcast whatever the input), so that a later join on the
    id shuffles few other texts."""
    slot = F.pmod(F.xxhash64("doc_id"), F.lit(_SLOTS))
    bits = ids.select(F.xxhash64("doc_id").alias("h")).select(F.pmod("h", F.lit(_SLOTS)).alias("slot")).groupBy(F.bitmap_bucket_number("slot").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("slot")).alias("bits"))
    marked = docs.withColumn("slot", slot).withColumn("bucket", F.bitmap_bucket_number("slot"))
    position = F.bitmap_bit_position("slot")
    octet = F.conv(F.hex(F.substring("bits", (position / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    hit = F.expr("shiftright(octet, cast(place % 8 as int)) & 1")
    return marked.join(F.broadcast(bits), "bucket").withColumns({"octet": octet, "place": position}).filter(hit == 1).drop("slot", "bucket", "bits", "octet", "place")


#: A key that a large part of all rows may share is dealt over this many tasks.
SALTS = 8


def _salted(rows: DataFrame, key: str, others: DataFrame) -> DataFrame:
    """rows joined with others on a key that is unique in others and may be hot in
    rows: others stand SALTS times, a row meets one of them."""
    spread = others.withColumn("salt", F.explode(F.array([F.lit(k) for k in range(SALTS)])))
    return rows.withColumn("salt", F.pmod(F.xxhash64("rep", F.lit(3)), F.lit(SALTS)).cast("int")).join(spread, [key, "salt"]).drop("salt")


class _Groups:
    """Confirmed links so far and the components that they make."""

    def __init__(self, docs: DataFrame, facts: DataFrame, scratch: Scratch):
        self.docs, self.facts, self.scratch = docs, facts, scratch
        self.links: DataFrame | None = None
        self.labels: DataFrame | None = None

    def _add(self, links: DataFrame) -> None:
        links = self.scratch.keep(links)
        if links.isEmpty():
            return
        self.links = links if self.links is None else self.links.unionByName(links)
        old = self.labels
        self.labels = self.scratch.keep(connected_components(self.links, scratch=self.scratch))
        if old is not None:
            self.scratch.drop(old)

    def follow_leaders(self, members: DataFrame) -> None:
        """Links members with their node's leader, where sketches, then full sets
        agree. Members that are in their leader's component add nothing."""
        pairs = members.filter("rep <> leader").select("leader", "rep").distinct()
        if self.labels is not None:
            leading = self.of(members.select(F.col("leader").alias("rep")).distinct()).select(F.col("rep").alias("leader"), F.col("comp").alias("led"))
            pairs = _salted(self.of(pairs), "leader", leading).filter("comp <> led").select("leader", "rep")
        left = self.facts.select(F.col("rep").alias("leader"), F.col("n").alias("n_a"), F.col("sketch").alias("s_a"))
        right = self.facts.select("rep", F.col("n").alias("n_b"), F.col("sketch").alias("s_b"))
        links = self.scratch.keep(pairs.join(right, "rep").join(left, "leader").mapInArrow(released(_near_enough), "leader long, rep long"))
        chunked = links.withColumn("chunk", F.pmod(F.xxhash64("rep", F.lit(9)), F.lit(SALTS)).cast("int"))
        leaders = chunked.select("leader", "chunk").distinct().select("leader", "chunk", F.col("leader").alias("who"), F.lit(0).alias("member"))
        ends = leaders.unionByName(chunked.select("leader", "chunk", F.col("rep").alias("who"), F.lit(1).alias("member")))
        texts = only_ids(self.docs, ends.select(F.col("who").alias("doc_id"))).select(F.col("doc_id").alias("who"), "text")
        rows = ends.join(texts, "who").repartition("leader", "chunk").sortWithinPartitions("leader", "chunk", "member")
        self._add(rows.select("leader", "chunk", "who", "member", "text").mapInArrow(released(_compare_leaders), "a long, b long"))
        self.scratch.drop(links)

    def compare(self, nodes: DataFrame) -> None:
        """Compares the members of nodes of bounded size exhaustively."""
        lists = nodes.join(self.facts, "rep").groupBy("node").agg(F.collect_list(F.struct("rep", "comp", "n", "sketch")).alias("members"))
        clusters = self.scratch.keep(lists.mapInArrow(released(_clusters), "cluster long, rep long, comp long").distinct())
        texts = only_ids(self.docs, clusters.select(F.col("rep").alias("doc_id"))).select(F.col("doc_id").alias("rep"), "text")
        rows = clusters.join(texts, "rep").repartition(F.col("cluster")).sortWithinPartitions("cluster")
        self._add(rows.select("cluster", "rep", "comp", "text").mapInArrow(released(_compare_clusters), "a long, b long"))
        self.scratch.drop(clusters)

    def of(self, rows: DataFrame) -> DataFrame:
        if self.labels is None:
            return rows.withColumn("comp", F.col("rep"))
        return rows.join(self.labels.select(F.col("id").alias("rep"), "component"), "rep", "left").withColumn("comp", F.coalesce("component", "rep")).drop("component")


def _near_enough(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n = np.concatenate([batch.column("n_a").to_numpy(), batch.column("n_b").to_numpy()])
        sketch = np.concatenate([_unpack(batch.column("s_a"), np.uint8, COORDINATES), _unpack(batch.column("s_b"), np.uint8, COORDINATES)])
        rows = np.arange(batch.num_rows)
        keep = pa.array(_similar(sketch, n, rows, rows + batch.num_rows) >= SKETCH_MIN)
        yield batch.select(["leader", "rep"]).filter(keep)


def _shared_nodes(nodes: DataFrame) -> DataFrame:
    """(node, size, leader) of nodes of two or more, once for each set of members."""
    sizes = nodes.groupBy("node").agg(F.count(F.lit(1)).alias("size"), F.sum(F.xxhash64("rep").cast("decimal(38,0)")).alias("who"), F.min("rep").alias("leader")).filter("size > 1")
    return sizes.groupBy("size", "who").agg(F.min("node").alias("node"), F.min("leader").alias("leader")).drop("who")


def _undecided(members: DataFrame) -> DataFrame:
    """Nodes that hold two or more components."""
    return members.groupBy("node").agg(F.min("comp").alias("low"), F.max("comp").alias("high")).filter("low < high").select("node")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, n_shingles, component_id, kept.

    component_id is the smallest id reachable over links (Jaccard of the 5-word
    shingle sets at least 0.75). A null text or one without words has no
    shingles and links with nothing. A null id gets a null component and is
    kept. Repeated rows get equal results; an id that repeats with different
    texts links through any of them. Other columns are ignored; an empty table
    gives an empty result."""
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    scratch = Scratch(spark, "near-dedup")
    own = scratch.keep(signatures(docs))
    reps = scratch.keep(own.filter("set_key is not null and doc_id is not null").groupBy("set_key").agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("sig").alias("sig"), F.first("sketch").alias("sketch")))
    facts = scratch.keep(reps.groupBy("rep").agg(F.max("n").alias("n"), F.max("sketch").alias("sketch")))
    groups = _Groups(docs.filter("doc_id is not null"), facts, scratch)

    nodes = reps.select("rep", "sig").mapInArrow(released(_root_nodes), "node long, rep long")
    small: list[DataFrame] = []
    for level in range(LEVELS):
        nodes = scratch.keep(nodes)
        members = scratch.keep(_salted(nodes, "node", _shared_nodes(nodes)))
        scratch.drop(nodes)
        groups.follow_leaders(members)
        labelled = groups.of(members)
        live = scratch.keep(_salted(labelled, "node", _undecided(labelled)))
        scratch.drop(members)
        small.append(live.filter(F.col("size") <= SMALL).select("node", "rep"))
        crowded = live.filter(F.col("size") > SMALL)
        if crowded.isEmpty():
            break
        if level == LEVELS - 1:
            small.append(_blocks(crowded).select("node", "rep"))
            break
        nodes = crowded.select("node", "rep").join(reps.select("rep", "sig"), "rep").mapInArrow(released(_branch), "node long, rep long")
    groups.compare(groups.of(reduce(DataFrame.unionByName, small)))
    out = own.select("doc_id", "n_shingles", "set_key").join(groups.of(reps.select("set_key", "rep")).select("set_key", "comp"), "set_key", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("comp", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def _blocks(rows: DataFrame) -> DataFrame:
    """Nodes that stay crowded at the last level, dealt into pairs of bounded
    blocks, so that their remaining comparisons spread over many tasks. Pairs of
    blocks of the node's largest component alone are left out: they add nothing."""
    held = rows.groupBy("node", "comp").agg(F.count(F.lit(1)).alias("n"))
    half = SMALL // 2
    sizes = held.groupBy("node").agg(F.max_by("comp", F.struct("n", "comp")).alias("main"), F.ceil(F.max("n") / half).alias("inner"), F.ceil((F.sum("n") - F.max("n")) / half).alias("outer"))
    dealt = _salted(rows, "node", sizes)
    seed = F.xxhash64("rep", F.lit(5))
    block = F.when(F.col("comp") == F.col("main"), F.pmod(seed, F.col("inner"))).otherwise(F.col("inner") + F.pmod(seed, F.col("outer")))
    least = F.when(F.col("comp") == F.col("main"), F.col("inner")).otherwise(F.lit(0))
    others = F.sequence(least, F.col("inner") + F.col("outer") - 1)
    pairs = F.transform(others, lambda k: F.struct(F.least(k, "block").alias("i"), F.greatest(k, "block").alias("j")))
    dealt = dealt.withColumn("block", block).withColumn("pair", F.explode(pairs))
    return dealt.withColumn("node", F.xxhash64("node", "pair.i", "pair.j")).select(*rows.columns)


def op1_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
