"""N-gram Jaccard join: candidates from a count-vector R-tree, verified on whole shingle sets.

A document's set holds the hashes of its distinct runs of ``size`` words. Hashes fall into groups, more of
them for larger sets; the numbers per group are a point. Two sets share at most the sum of the smaller coordinates, so an
R-tree over points, whose boxes keep the largest coordinate and the smallest set size, finds for a set all
others that may still reach the threshold.

Routing brings sets that may link together without comparing all. Sets that link differ in few shingles; for
a class of sizes, if the hash space is cut into more parts than can differ, at least one part is equal.
Every set sends a key for each of its parts (its class's and the next class's); only sets that share a key
meet in a tree. There are so many parts that nearly every set fills more than can differ; only a set that
does not sends keys for its empty parts too.
Inside a tree only stars are kept, each node tied to the smallest one that surviving pairs reach, so a group of
n near copies costs n links, the same ones whichever key brings them. The survivors' components are then read
again, and pairs not yet connected are verified exactly: a large component is cut into chunks, each with a few
sets that all chunks have, and only what a chunk does not connect to the component's largest group goes on to
meet the whole component, tile by tile. So a group of near copies costs chunks, not the square of them.

Equal sets are one class from the start. Large trees and components are cut into tiles of bounded size. A key
that very many sets send is one group of a window, which spills; no other key of these sets is in its task.

Defined cases: null and empty texts have an empty set and link with nothing; fewer words than ``size`` make
one shingle of all words; a null id takes no part and has a null component; rows of one id are one node per
distinct set and keep the id as their label; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bytewords import Words, gram_hashes, mix64, pieces
from .common import drop_written, let_go, release, ship_code, written
from .components import CHUNK, components, star
from .grouped import groups, slices, tiled

#: Least and most groups, powers of two, and shingles for each group: with few in a group, chance adds little to the bound.
GROUPS, MOST_GROUPS = 64, 4096
GROUP_SHINGLES = 4
LEAF = 32
#: Sets in a tile of a large tree or component, and bytes of text in a tile of a component.
TILE_SETS = 512
TILE_BYTES = 8 << 20
#: Sets of a component that every chunk of it has.
SHARED = 8
#: Bytes of text whose keys are held together: a text of n words makes about n keys.
KEY_BYTES = 1 << 20


class CountTree:
    """R-tree over count vectors, packed by halving along the widest coordinate."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray, percent: int):
        self.points, self.sizes, self.percent = points.astype(np.int32), sizes.astype(np.int64), percent
        self.root = self._pack(np.arange(len(points)))

    def _pack(self, at: np.ndarray):
        box = (self.points[at].max(0), int(self.sizes[at].min()))
        if len(at) <= LEAF:
            return (*box, at, None)
        part = self.points[at]
        wide = int((part.max(0) - part.min(0)).argmax())
        order = at[np.argsort(part[:, wide], kind="stable")]
        half = len(order) // 2
        return (*box, None, (self._pack(order[:half]), self._pack(order[half:])))

    def _reaches(self, shared, mine: int, other):
        return shared * (100 + self.percent) >= self.percent * (mine + other)

    def pairs(self, apart=None):
        """Arrays (i, j), i before j, of pairs of points that may share enough: leaves met with the tree, box by box.

        ``apart(leaf, leaf)`` tells whether two leaves still have something to connect.
        """
        leaves, stack = [], [self.root]
        while stack:
            node = stack.pop()
            if node[3]:
                stack.extend(node[3])
            else:
                leaves.append(node)
        for top, least, at, _ in leaves:
            stack = [self.root]
            while stack:
                other_top, other_least, other, below = stack.pop()
                if not self._reaches(int(np.minimum(top, other_top).sum()), least, other_least):
                    continue
                if below:
                    stack.extend(below)
                    continue
                if other[0] < at[0] or (apart and not apart(at, other)):
                    continue  # the other leaf brings this pair of leaves
                shared = np.minimum(self.points[at][:, None], self.points[other][None]).sum(2)
                i, j = np.nonzero(self._reaches(shared, self.sizes[at][:, None], self.sizes[other][None]))
                i, j = at[i], other[j]
                once = i < j if other[0] == at[0] else i != j
                yield i[once], j[once]


class Forest:
    """Union-find; ``join`` tells whether two trees became one, ``apart`` whether some items are in two trees or more."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def top(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = self.up[self.up[i]]
            i = self.up[i]
        return i

    def join(self, i: int, j: int) -> bool:
        i, j = self.top(i), self.top(j)
        if i != j:
            self.up[max(i, j)] = min(i, j)
        return i != j

    def apart(self, some: np.ndarray, others: np.ndarray) -> bool:
        first = self.top(int(some[0]))
        return any(self.top(i) != first for items in (some, others) for i in items.tolist())


def sets_of(texts: list[bytes | None], size: int) -> Iterator[tuple[int, np.ndarray]]:
    """(place of the text, sorted distinct shingle hashes) of each text."""
    place, held = -1, []
    for w in pieces(texts, overlap=size - 1, lower=True):
        for d, short, u in _sets(w, size):
            if d != place and place >= 0:
                yield place, _whole(held)
                held = []
            place = d
            held.append((short, u))
    if place >= 0:
        yield place, _whole(held)


def _whole(parts: list[tuple[bool, np.ndarray]]) -> np.ndarray:
    """The set of a text from its parts; while a long text has too few words for a shingle, its latest part has all of them."""
    if len(parts) == 1:
        return parts[0][1]
    full = [u for short, u in parts if not short]
    return np.unique(np.concatenate(full)) if full else parts[-1][1]


def _sets(w: Words, size: int) -> Iterator[tuple[int, bool, np.ndarray]]:
    """(text, whether all words so far are fewer than a shingle has, hashes) of each part."""
    h = w.hashes()
    grams = gram_hashes(h, size)
    first = w.first.tolist()
    for p, d in enumerate(w.docs.tolist()):
        lo, hi = first[p], first[p + 1]
        if hi - lo >= size:
            yield d, False, np.unique(grams[lo : hi - size + 1])
        elif hi > lo and w.offsets[p] == 0:
            yield d, True, gram_hashes(h[lo:hi], hi - lo) ^ np.uint64(hi - lo)
        else:
            yield d, True, np.zeros(0, np.uint64)


def groups_for(n: int, shingles: int = GROUP_SHINGLES) -> int:
    """Groups of a set of ``n`` hashes."""
    return min(MOST_GROUPS, max(GROUPS, 1 << max(0, n // shingles - 1).bit_length()))


def folded(vectors: list[bytes]) -> np.ndarray:
    """Points of equal length: longer vectors are summed down to the shortest, which keeps the bound a bound."""
    least = min(map(len, vectors)) // 2
    return np.stack([np.frombuffer(v, np.uint16).reshape(-1, least).sum(0, dtype=np.int32) for v in vectors])


def count_vector(u: np.ndarray, groups: int = GROUPS) -> np.ndarray:
    return np.bincount((u >> np.uint64(8)).astype(np.int64) % groups, minlength=groups).astype(np.int32)


@lru_cache(maxsize=16)
def size_classes(percent: int, upto: int) -> np.ndarray:
    """First sizes of classes: sets that link lie in one class or in neighbouring ones."""
    bounds = [1]
    while bounds[-1] <= upto:
        bounds.append(bounds[-1] * 100 // percent + 1)
    return np.array(bounds)


@lru_cache(maxsize=4096)
def part_plan(least: int, largest: int, percent: int) -> tuple[int, int]:
    """(parts, parts that a set should fill) for sets of ``least`` to ``largest`` shingles; (0, 0) if only equal sets link.

    As many parts as can differ and one more must be filled, so that an equal part is not an empty one. Parts
    are added until sets of the smallest size fill that many by three standard deviations.
    """
    differ = (100 - percent) * 2 * largest // (100 + percent)
    if not differ:
        return 0, 0
    parts = differ + 2
    while parts < 20 * (differ + 1):
        empty = math.exp(-least / parts)
        spread = math.sqrt(parts * empty * (1 - (1 + least / parts) * empty))
        if parts * (1 - empty) - 3 * spread >= differ + 1:
            break
        parts += 1
    return parts, differ + 1


def part_keys(u: np.ndarray, percent: int) -> np.ndarray:
    """The keys under which a set may meet those it links with."""
    n = len(u)
    bounds = size_classes(percent, 1 << max(10, (2 * n).bit_length() + 1))
    own = int(np.searchsorted(bounds, n, side="right")) - 1
    out, place, content = [], (u >> np.uint64(20)).astype(np.int64), mix64(u ^ np.uint64(0xA5A5A5A5A5A5A5A5))
    for c in (own, own + 1):
        largest = int(bounds[c + 1]) - 1
        least = -(-percent * int(bounds[c]) // 100)
        if n < least:
            continue
        parts, fill = part_plan(least, largest, percent)
        if not parts:
            continue
        at = place % parts
        sums, filled = np.zeros(parts, np.uint64), np.bincount(at, minlength=parts) > 0
        np.add.at(sums, at, content)
        which = np.flatnonzero(filled) if filled.sum() >= fill else np.arange(parts)
        out.append(mix64(sums[which] + mix64(which.astype(np.uint64) + np.uint64((c + 1) << 32))))
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def shingle_stats(docs: DataFrame, size: int, id_col: str) -> DataFrame:
    """doc, row, n, node and check (two halves of the set's digest), bytes: a row for each row of ``docs``."""
    ship_code(docs.sparkSession)

    def run(batches):
        let_go()
        for batch in slices(batches, 2):
            texts = batch.column(2).cast(pa.large_binary()).to_pylist()
            n, digest = np.zeros(len(texts), np.int64), np.zeros((len(texts), 2), np.int64)
            for d, u in sets_of(texts, size):
                n[d] = len(u)
                digest[d] = np.frombuffer(hashlib.blake2b(u.tobytes(), digest_size=16).digest(), np.int64)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0), batch.column(1), pa.array(n), pa.array(np.ascontiguousarray(digest[:, 0])),
                    pa.array(np.ascontiguousarray(digest[:, 1])), pa.array([len(t or b"") for t in texts], pa.int64()),
                ],
                names=["doc", "row", "n", "node", "check", "bytes"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    return _keyed(docs, id_col).mapInArrow(run, f"doc {kind}, row long, n long, node long, check long, bytes long")


def _keyed(docs: DataFrame, id_col: str) -> DataFrame:
    return docs.select(F.col(id_col).alias("doc"), F.xxhash64(F.col(id_col), F.col("text")).alias("row"), "text")


def _keys(texts: DataFrame, size: int, percent: int) -> DataFrame:
    """key, node for every part of every set of ``texts`` (node, text)."""

    def run(batches):
        let_go()
        for batch in slices(batches, 1, KEY_BYTES):
            raw = batch.column(1).cast(pa.large_binary()).to_pylist()
            at, keys = [], []
            for d, u in sets_of(raw, size):
                if len(u):
                    keys.append(part_keys(u, percent))
                    at.append(np.full(len(keys[-1]), d))
            if keys:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.concatenate(keys).view(np.int64)), batch.column(0).take(pa.array(np.concatenate(at)))], names=["key", "node"]
                )

    return texts.mapInArrow(run, "key long, node long")


def _vectors(texts: DataFrame, size: int) -> DataFrame:
    """node, n, vector (little-endian 16-bit counts) of ``texts`` (node, text)."""

    def run(batches):
        let_go()
        for batch in slices(batches, 1):
            raw = batch.column(1).cast(pa.large_binary()).to_pylist()
            n, vec = [0] * len(raw), [b""] * len(raw)
            for d, u in sets_of(raw, size):
                n[d], vec[d] = len(u), count_vector(u, groups_for(len(u))).astype(np.uint16).tobytes()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(vec, pa.binary())], names=["node", "n", "vector"])

    return texts.mapInArrow(run, "node long, n long, vector binary")


class _Links:
    """Collects links of many groups and hands them out as stars, so that groups with the same nodes send one link a node."""

    def __init__(self):
        self.a, self.b = [], []

    def star(self, forest: Forest, nodes: list[int]) -> None:
        """A link from every node of a tree to the tree's first one."""
        for i, node in enumerate(nodes):
            top = forest.top(i)
            if top != i:
                self.a.append(node)
                self.b.append(nodes[top])

    def batch(self, least: int = 1):
        if len(self.a) >= least:
            u, v = star(np.array(self.a, np.int64), np.array(self.b, np.int64))
            self.a, self.b = [], []
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["a", "b"])


def _survivors(met: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) that span the pairs whose count vectors leave the threshold in reach, tree by tree."""

    def run(batches):
        let_go()
        out = _Links()
        for group in groups(batches, 2):
            nodes = group.column("node").to_pylist()
            if len(nodes) > 1:
                points = folded(group.column("vector").to_pylist())
                tree, forest = CountTree(points, group.column("n").to_numpy(), percent), Forest(len(nodes))
                for left, right in tree.pairs(forest.apart):
                    for i, j in zip(left.tolist(), right.tolist(), strict=True):
                        forest.join(i, j)
                out.star(forest, nodes)
            yield from out.batch(CHUNK)
        yield from out.batch()

    cut = tiled(met, F.ceil(F.col("members") / TILE_SETS))
    sorted_rows = cut.select("key", "tile", "node", "n", "vector").repartition("key", "tile").sortWithinPartitions("key", "tile", "node")
    return sorted_rows.mapInArrow(run, "a long, b long")


def _verified(rows: DataFrame, size: int, percent: int) -> DataFrame:
    """Links (a, b) that span the pairs of a (component, tile) whose sets reach the threshold.

    ``rows``: component, tile, node, open, label, text. Nodes of one label are connected already; of two nodes
    one must be ``open``.
    """

    def run(batches):
        let_go()
        out = _Links()
        for group in groups(batches, 2):
            nodes = group.column("node").to_pylist()
            is_open = group.column("open").to_numpy(zero_copy_only=False)
            if len(nodes) > 1 and is_open.any():
                sets = [u for _, u in sets_of(group.column("text").cast(pa.large_binary()).to_pylist(), size)]
                width = groups_for(min(map(len, sets)), 1)
                tree = CountTree(np.stack([count_vector(u, width) for u in sets]), np.array(list(map(len, sets))), percent)
                forest, first = Forest(len(nodes)), {}
                for i, label in enumerate(group.column("label").to_pylist()):
                    forest.join(first.setdefault(label, i), i)
                for left, right in tree.pairs(forest.apart):
                    some = is_open[left] | is_open[right]
                    for i, j in zip(left[some].tolist(), right[some].tolist(), strict=True):
                        if forest.top(i) != forest.top(j):
                            shared = len(np.intersect1d(sets[i], sets[j], assume_unique=True))
                            if 100 * shared >= percent * (len(sets[i]) + len(sets[j]) - shared):
                                forest.join(i, j)
                                out.a.append(nodes[i])
                                out.b.append(nodes[j])
            yield from out.batch(CHUNK)
        yield from out.batch()

    sorted_rows = rows.select("component", "tile", "node", "open", "label", "text").repartition("component", "tile").sortWithinPartitions("component", "tile", "node")
    return sorted_rows.mapInArrow(run, "a long, b long")


def _part(width) -> F.Column:
    return F.pmod(F.xxhash64("node"), width).cast("int")


def _chunks(maybe: DataFrame) -> DataFrame:
    """component, tile, node, open, label: each node in one chunk of its component, a few nodes in all of them."""
    own = maybe.select("component", _part(F.col("wide")).alias("tile"), "node")
    nth = F.row_number().over(Window.partitionBy("component").orderBy("node"))
    few = maybe.where("wide > 1").withColumn("nth", nth).where(F.col("nth") <= SHARED)
    few = few.select("component", F.explode(F.sequence(F.lit(0), (F.col("wide") - 1).cast("int"))).alias("tile"), "node")
    return own.unionByName(few).distinct().select("*", F.lit(True).alias("open"), F.col("node").alias("label"))


def _rest(maybe: DataFrame, links: DataFrame) -> DataFrame:
    """component, tile, node, open, label: what chunks left apart from a component's largest group, against all of it."""
    wide = maybe.where("wide > 1")
    tied = written(components(links), "tied")
    named = wide.join(tied.select(F.col("id").alias("node"), F.col("component").alias("tied")), "node", "left").withColumn("label", F.coalesce("tied", "node"))
    size = named.groupBy("component", "label").agg(F.count(F.lit(1)).alias("held"), F.sum("bytes").alias("bytes"))
    home = size.groupBy("component").agg(F.max_by("label", F.struct("held", "label")).alias("home"))
    left = size.join(home, "component").where("label <> home").groupBy("component").agg(
        F.first("home").alias("home"), F.greatest(F.ceil(F.sum("held") / TILE_SETS), F.ceil(F.sum("bytes") / TILE_BYTES)).cast("int").alias("slots")
    )
    rows = named.join(left, "component").select("component", "node", "label", F.col("wide").cast("int").alias("wide"), "slots", (F.col("label") != F.col("home")).alias("open"))
    closed = rows.select("*", F.explode(F.sequence(F.lit(0), F.col("slots") - 1)).alias("slot")).select(
        "component", (_part(F.col("wide")).cast("long") * F.col("slots") + F.col("slot")).alias("tile"), "node", F.lit(False).alias("open"), "label"
    )
    asks = rows.where("open").select("*", F.explode(F.sequence(F.lit(0), F.col("wide") - 1)).alias("slot")).select(
        "component", (F.col("slot").cast("long") * F.col("slots") + _part(F.col("slots"))).alias("tile"), "node", "open", "label"
    )
    return closed.unionByName(asks).groupBy("component", "tile", "node").agg(F.bool_or("open").alias("open"), F.first("label").alias("label"))


def jaccard_groups(docs: DataFrame, size: int = 5, percent: int = 80, id_col: str = "doc_id") -> DataFrame:
    """doc, row, n_shingles, component_id, kept: a row for each row of ``docs``.

    Sets link when 100 * intersection >= percent * union; component_id is the smallest id that links reach.
    ``kept``: the row's own id is the component's (rows without words or id always stay).
    """
    spark = docs.sparkSession
    stats = written(shingle_stats(docs, size, id_col), "stats")
    real = stats.where("n > 0 AND doc IS NOT NULL")
    nodes = real.groupBy("node").agg(F.min("doc").alias("rep"), F.max("n").alias("n"), F.max("bytes").alias("bytes"))
    owners = real.select("doc", "row", "node").join(nodes.select("node", F.col("rep").alias("doc")), ["node", "doc"], "left_semi")
    picks = written(owners.groupBy("node").agg(F.min("doc").alias("doc"), F.min("row").alias("row")), "picks")
    release(spark)

    def texts_of(wanted: DataFrame, *cols: str) -> DataFrame:
        own = _keyed(docs, id_col)
        own = own.dropDuplicates(["doc", "row"]) if repeated else own
        return own.join(wanted, ["doc", "row"], "inner").select(*cols, "node", "text")

    counts = stats.agg(F.count(F.lit(1)), F.count_distinct("doc", "row"), F.count_if(F.col("doc").isNull())).collect()[0]
    repeated = counts[0] > counts[1] + counts[2]

    # keys that two sets or more send; of keys with the same members, one
    by_key = Window.partitionBy("key")
    keyed = _keys(texts_of(picks), size, percent)
    shared = keyed.select(
        "key", "node", F.count(F.lit(1)).over(by_key).alias("members"), F.bit_xor(F.xxhash64("node")).over(by_key).alias("who"), F.min("node").over(by_key).alias("least")
    ).where("members > 1")
    shared = written(shared, "shared")
    release(spark)
    once = shared.where("node = least").groupBy("members", "who", "least").agg(F.min("key").alias("key")).select("key")
    met = written(shared.join(once, "key", "left_semi").select("key", "node", "members"), "met")
    drop_written(shared)
    release(spark)
    wanted = picks.join(met.select("node").distinct(), "node", "left_semi")
    vectors = written(_vectors(texts_of(wanted), size), "vectors")
    release(spark)
    near = written(_survivors(met.join(vectors, "node", "inner"), percent), "near")
    drop_written(met, vectors)
    release(spark)
    maybe = components(near).withColumnRenamed("id", "node")
    maybe = maybe.join(nodes.select("node", "bytes"), "node", "inner")
    width = maybe.groupBy("component").agg(
        F.greatest(F.ceil(F.count(F.lit(1)) / TILE_SETS), F.ceil(F.sum("bytes") / TILE_BYTES)).alias("wide")
    )
    maybe = written(maybe.join(width, "component", "inner").join(picks, "node", "inner"), "maybe")

    def checked(places: DataFrame) -> DataFrame:
        asked = places.join(maybe.select("node", "doc", "row"), "node", "inner")
        return _verified(texts_of(asked, "component", "tile", "open", "label"), size, percent)

    links = written(checked(_chunks(maybe)), "verified")
    release(spark)
    if maybe.where("wide > 1").take(1):
        links = links.unionByName(written(checked(_rest(maybe, links)), "verified"))
        release(spark)
    linked = written(components(links), "linked").withColumnRenamed("id", "node")
    reps = linked.join(nodes, "node", "inner").groupBy("component").agg(F.min("rep").alias("lowest"))
    lowest = linked.join(reps, "component", "inner").select("node", "lowest")
    label = written(nodes.select("node", "rep").join(lowest, "node", "left").select("node", F.coalesce("lowest", "rep").alias("component_id")), "labels")
    release(spark)
    rows = stats.join(label.withColumnRenamed("node", "of"), (F.col("node") == F.col("of")) & (F.col("n") > 0) & F.col("doc").isNotNull(), "left")
    rows = rows.withColumn("component_id", F.coalesce("component_id", "doc"))
    return rows.select("doc", "row", F.col("n").alias("n_shingles"), "component_id", (F.col("component_id").isNull() | (F.col("component_id") == F.col("doc"))).alias("kept"))
