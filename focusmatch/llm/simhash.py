"""SimHash near-duplicates, found with BK-trees over shards of fingerprints.

Fingerprints that may be within the radius share a shard: their bits are equal in
some choice of blocks.  A shard with many members is cut anew by the bits that are
still free, so no shard grows beyond a bound and the work does not grow with the
square of a hot one.  A shard's members go into one BK-tree, a node's children keyed
by their Hamming distance to it.  Up to a counted number of members all trees are
broadcast, and every fingerprint walks those of its shards along the edges within the
radius; beyond it a tree is walked where it is built.

Near-duplicate texts share a min-hash, and their shards cannot be cut by bits: these
are dealt out in parts, one tree each, which meet each other up to a number of them; of
larger shards one member of each group found goes into another round.  An exact
filter finds what remains.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from focusmatch.llm.shingles import shingle_hashes, simhash
from focusmatch.plans.components import connected_components
from focusmatch.runtime import drop_table, materialise


#: Bits, as a power of two, of the map of ids whose texts are hashed again.
SLOTS = 25
WHOLE = (1 << 64) - 1


class BKTree:
    """Fingerprints by Hamming distance; the values are positions in a list."""

    def __init__(self):
        self.prints: list[int] = []
        self.children: list[dict[int, int]] = []

    def add(self, value: int) -> int:
        """Insert and return its position; an equal fingerprint becomes a child at distance 0."""
        self.prints.append(value)
        self.children.append({})
        new = len(self.prints) - 1
        at = 0
        while new:
            d = (value ^ self.prints[at]).bit_count()
            below = self.children[at].get(d)
            if below is None:
                self.children[at][d] = new
                break
            at = below
        return new

    def within(self, value: int, radius: int) -> Iterator[int]:
        """Positions at distance ``radius`` or less."""
        if not self.prints:
            return
        prints, children, todo = self.prints, self.children, [0]
        while todo:
            at = todo.pop()
            d = (value ^ prints[at]).bit_count()
            if d <= radius:
                yield at
            below = children[at]
            if below:
                low, high = d - radius, d + radius
                todo += [c for k, c in below.items() if low <= k <= high]


    def packed(self) -> bytes:
        """Fingerprints, then each node's parent and distance to it (0 for the root)."""
        parent, edge = np.zeros(len(self.prints), "<i4"), np.zeros(len(self.prints), "u1")
        for at, below in enumerate(self.children):
            for d, child in below.items():
                parent[child], edge[child] = at, d
        return np.array(self.prints, "<u8").tobytes() + parent.tobytes() + edge.tobytes()

    @classmethod
    def unpacked(cls, raw: bytes) -> BKTree:
        n, tree = len(raw) // 13, cls()
        tree.prints = np.frombuffer(raw, "<u8", n).tolist()
        tree.children = [{} for _ in range(n)]
        for child, (at, d) in enumerate(zip(np.frombuffer(raw, "<i4", n, 8 * n).tolist(), np.frombuffer(raw, "u1", n, 12 * n).tolist())):
            if child:
                tree.children[at][d] = child
        return tree


class _Sets:
    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, a: int, b: int) -> None:
        a, b = self.find(a), self.find(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)


def packed(hashes: np.ndarray) -> bytes:
    """The distinct hashes in order, the upper 48 bits of each."""
    return np.unique(hashes >> np.uint64(16)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()


def unpacked(shingles: bytes) -> np.ndarray:
    out = np.zeros((len(shingles) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(shingles, np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel()


def jaccard_reaches(a: np.ndarray, b: np.ndarray, similarity: float) -> bool:
    """Whether two ordered sets are alike by ``similarity`` or more, on all their members."""
    if min(len(a), len(b)) < similarity * max(len(a), len(b)):
        return False
    both = np.sort(np.concatenate([a, b]))
    shared = int(np.count_nonzero(both[1:] == both[:-1]))
    return len(both) == 0 or shared / (len(both) - shared) >= similarity


def prefix_length(size: int, similarity: float) -> int:
    """So many least members of a set, in any order: sets alike by ``similarity`` share one of these."""
    return size - math.ceil(similarity * size - 1e-9) + 1 if size else 0


def prefix_of(shingles: np.ndarray, similarity: float, common: np.ndarray) -> np.ndarray:
    """The first shingles (32 bits each) in an order that puts the ``common`` ones last, else goes by hash."""
    if len(common):
        at = np.minimum(np.searchsorted(common, shingles), len(common) - 1)
        late = common[at] == shingles
        shingles = np.concatenate([shingles[~late], shingles[late]])
    return (shingles[: prefix_length(len(shingles), similarity)] >> np.uint64(16)).astype(np.uint32).view(np.int32)


def common_shingles(docs: DataFrame, size: int, text_col: str, share: float = 1 / 16, least: int = 4000, most: int = 1_000_000) -> np.ndarray:
    """Shingles that a sample shows to be in many texts, at most ``most`` (8 MB), in order.

    They only order the shingles, and any order gives the same links: it decides how many pairs are looked at.  The
    sample grows with the texts, so that how many texts a shingle may be in without being seen does not.
    """
    total = docs.count()
    seen = docs.select(F.col(text_col).alias("text")).sample(min(1.0, max(share, least / max(total, 1))), 3)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for text in batch.column(0).cast(pa.binary()):
                h = np.unique(shingle_hashes(text.as_py(), size) >> np.uint64(16)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(h)], ["h"])

    often = seen.mapInArrow(run, "h long").groupBy("h").count().where("count > 2").orderBy(F.desc("count"), "h").limit(most)
    return np.sort(often.select("h").toPandas()["h"].to_numpy().astype(np.uint64))  # bounded by ``most``


def print_frame(docs: DataFrame, size: int, id_col: str = "doc_id", text_col: str = "text", keys: int = 0, similarity: float | None = None, common: np.ndarray | None = None) -> DataFrame:
    """Fingerprint of every whole text: ``doc_id, print`` (signed 64 bits).

    ``keys``: also that many min-hashes of the shingles (``mins``).  ``similarity``: also
    the hash of the set of shingles (``node``), its ``size`` and its prefix (``prefix``, see
    :func:`prefix_of`).  A null text counts as empty; its fingerprint is zero and it has no min-hashes.
    """
    import xxhash

    whole_sets = similarity is not None
    ranks = common if common is not None else np.zeros(0, np.uint64)
    schema = "doc_id long, print long" + ", mins array<long>" * bool(keys) + ", node long, size int, prefix array<int>" * whole_sets
    mix = np.random.default_rng(7).integers(0, 1 << 63, keys, dtype=np.uint64) * np.uint64(2) + np.uint64(1)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                batch = whole.slice(at, 1000)
                prints, mins, nodes, sizes, starts = [], [], [], [], []
                for text in batch.column(1).cast(pa.binary()):
                    h = shingle_hashes(text.as_py(), size)
                    prints.append(simhash(h))
                    if keys:
                        # a multiplied hash ranks shingles anew; its upper bits decide
                        mins.append([int((h * m).min() >> np.uint64(1)) for m in mix] if len(h) else [])
                    if whole_sets:
                        shingles = packed(h)
                        nodes.append(xxhash.xxh64_intdigest(shingles))
                        sizes.append(len(shingles) // 6)
                        starts.append(prefix_of(unpacked(shingles), similarity, ranks))
                columns = [batch.column(0), pa.array(np.array(prints, np.uint64).view(np.int64))]
                columns += [pa.array(mins, pa.list_(pa.int64()))] * bool(keys)
                if whole_sets:
                    columns += [pa.array(np.array(nodes, np.uint64).view(np.int64)), pa.array(sizes, pa.int32()), pa.array(starts, pa.list_(pa.int32()))]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "print"] + ["mins"] * bool(keys) + ["node", "size", "prefix"] * whole_sets)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, schema)


def shingle_sets(docs: DataFrame, needed: DataFrame, size: int, id_col: str, text_col: str) -> DataFrame:
    """``node, shingles`` of the nodes in ``needed`` (``node, first``), from the texts, which are hashed again.

    Sets are larger than anything else here, so they are not written with the
    fingerprints; a bitmap of the hashed ids lets other texts go before they are read.
    """
    import xxhash

    slot = lambda id_: F.pmod(F.xxhash64(id_), F.lit(1 << SLOTS))
    place = slot(F.col("first")) + 1  # buckets count from one
    maps = needed.where("first is not null").groupBy(F.bitmap_bucket_number(place).alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(place)).alias("bits"))
    bits = np.zeros(1 << SLOTS >> 3, np.uint8)
    for r in maps.collect():  # 4 MB in all, whatever the corpus
        part = np.frombuffer(bytes(r.bits), np.uint8)
        bits[(r.k - 1) * 4096 : r.k * 4096] = part

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.column(0).to_numpy(zero_copy_only=False)
            wanted = at < 0
            wanted |= bits[np.maximum(at, 0) >> 3] >> (np.maximum(at, 0) & 7).astype(np.uint8) & 1 == 1
            texts = batch.column(1).filter(pa.array(wanted)).cast(pa.binary())
            for k in range(0, len(texts), 500):
                sets = [packed(shingle_hashes(t.as_py(), size)) for t in texts[k : k + 500]]
                nodes = np.array([xxhash.xxh64_intdigest(x) for x in sets], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(sets, pa.binary())], ["node", "shingles"])

    number = F.col(id_col).cast("long")
    found = docs.select(F.when(number.isNull(), -1).otherwise(slot(number)).alias("slot"), F.col(text_col).alias("text")).mapInArrow(run, "node long, shingles binary")
    return found.join(needed.select("node").hint("merge"), "node").groupBy("node").agg(F.first("shingles").alias("shingles"))


def block_keys(radius: int, blocks: int) -> list[tuple[int, int]]:
    """(number, bit mask) of every choice of blocks that may stay equal.

    With 64 bits in ``blocks`` blocks, at most ``radius`` of them differ between
    fingerprints within the radius, so some choice of the others is equal in both.
    """
    edges = [64 * k // blocks for k in range(blocks + 1)]
    masks = [((1 << edges[k + 1]) - 1) ^ ((1 << edges[k]) - 1) for k in range(blocks)]
    return [(n, sum(masks[k] for k in keep)) for n, keep in enumerate(combinations(range(blocks), blocks - radius))]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def finer_keys(mask: int, radius: int, blocks: int) -> list[int]:
    """Masks that fix further bits: of the bits free in ``mask``, cut into blocks, every choice that must be equal."""
    free = [k for k in range(64) if not mask >> k & 1]
    edges = [len(free) * k // blocks for k in range(blocks + 1)]
    parts = [sum(1 << k for k in free[edges[k] : edges[k + 1]]) for k in range(blocks)]
    return [mask | sum(parts[k] for k in keep) for keep in combinations(range(blocks), blocks - radius)]


def bit_shards(nodes: DataFrame, radius: int, blocks: int, part: int) -> DataFrame:
    """``shard, node, print`` of all shards with two members or more; none has more than ``part`` distinct fingerprints.

    ``nodes``: a column ``print``, distinct.  ``shard`` is a mask and the bits under it.
    A shard beyond ``part`` is replaced by finer ones; with few bits left free it cannot be that large.
    """
    spark = nodes.sparkSession
    masks = [m for _, m in block_keys(radius, blocks)]
    under = lambda mask: F.struct(mask.alias("mask"), F.col("print").bitwiseAND(mask).alias("bits"))
    rows = nodes.select("print", F.explode(F.array(*[F.lit(_signed(m)) for m in masks])).alias("mask")).select("print", under(F.col("mask")).alias("shard"))
    found = []
    while True:
        size = materialise(rows.groupBy("shard").agg(F.count("*").alias("n")).where("n > 1"), "shards")
        rows = materialise(rows.join(size.hint("merge"), "shard"), "members")
        found.append(rows.where(F.col("n") <= part))
        hot = rows.where(F.col("n") > part)
        if not hot.limit(1).count():
            break
        finer = {m: finer_keys(m, radius, blocks) for m in masks}
        table = F.broadcast(spark.createDataFrame([(_signed(m), _signed(x)) for m in finer for x in finer[m]], "of long, mask long"))  # at most 6 to the number of cuts
        rows = hot.select("print", F.col("shard.mask").alias("of")).join(table, "of").select("print", under(F.col("mask")).alias("shard")).distinct()
        masks = sorted({x for m in finer for x in finer[m]})
    return reduce(DataFrame.unionByName, found).select("shard", F.col("print").alias("node"), "print")


def shard_trees(members: DataFrame) -> DataFrame:
    """``mask, bits, tree``: one packed BK-tree a shard, of ``shard`` (mask and bits), ``node``, ``print``."""
    rows = members.select("shard.mask", "shard.bits", "print").repartition("mask", "bits").sortWithinPartitions("mask", "bits", "print")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, tree = None, BKTree()
        for batch in batches:
            out = []
            for mask, bits, value in zip(*(c.to_pylist() for c in batch.columns)):
                if at != (mask, bits):
                    if at:
                        out.append((*at, tree.packed()))
                    at, tree = (mask, bits), BKTree()
                tree.add(value & WHOLE)
            if out:
                yield pa.RecordBatch.from_pydict(dict(zip(("mask", "bits", "tree"), map(list, zip(*out)))))
        if at:
            yield pa.RecordBatch.from_pydict({"mask": [at[0]], "bits": [at[1]], "tree": [tree.packed()]})

    return rows.mapInArrow(run, "mask long, bits long, tree binary")


def broadcast_links(members: DataFrame, radius: int, block: int = 16_384) -> DataFrame:
    """Links ``(a, b)`` that join all members within ``radius`` of each other in some shard.

    All trees go to every task as one broadcast row; each fingerprint walks the trees of
    its shards.  For members of a counted size (13 bytes each in the trees).
    """
    trees = materialise(shard_trees(members), "trees").agg(F.collect_list(F.struct("mask", "bits", "tree")).alias("trees"))
    asked = members.select("print").distinct()

    def blocks(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = batch.column(0).to_numpy()
            for at in range(0, len(prints), block):
                yield pa.RecordBatch.from_pydict({"prints": [prints[at : at + block].astype("<i8").tobytes()]})

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grown: dict[tuple[int, int], BKTree] = {}
        place: dict[int, int] = {}
        sets, masks = _Sets(0), []

        def of(value: int) -> int:
            if value not in place:
                place[value] = len(sets.up)
                sets.up.append(len(sets.up))
            return place[value]

        for batch in batches:
            for at in range(batch.num_rows):
                if not grown:
                    for t in batch.column(1)[at].as_py():
                        grown[t["mask"] & WHOLE, t["bits"] & WHOLE] = BKTree.unpacked(t["tree"])
                    masks = sorted({m for m, _ in grown})
                for value in np.frombuffer(batch.column(0)[at].as_py(), "<u8").tolist():
                    for mask in masks:
                        tree = grown.get((mask, value & mask))
                        if tree is not None:
                            for k in tree.within(value, radius):
                                if tree.prints[k] != value:
                                    sets.join(of(value), of(tree.prints[k]))
        groups: dict[int, list[int]] = {}
        for value, k in place.items():
            groups.setdefault(sets.find(k), []).append(_signed(value))
        out = [link for found in groups.values() for link in _branches(sorted(found))]
        if out:
            yield pa.RecordBatch.from_pydict({"a": [x for x, _ in out], "b": [y for _, y in out]})

    return asked.mapInArrow(blocks, "prints binary").crossJoin(F.broadcast(trees)).mapInArrow(run, "a long, b long")  # one row


def _branches(found: list[int]) -> list[tuple[int, int]]:
    """Links that join all of ``found`` as a tree of eight branches: as many as members, few at any of them."""
    return [(found[(k - 1) // 8], found[k]) for k in range(1, len(found))]


def shard_links(members: DataFrame, radius: int, alike: Callable[[np.ndarray, np.ndarray], bool] | None = None, loads: Callable[[DataFrame], DataFrame] | None = None, part: int = 2048, most_parts: int | None = None, turn: int = 0) -> DataFrame:
    """Links ``(a, b)`` that join all members within ``radius`` of each other in some shard.

    ``members``: ``shard, node, print``.  With ``alike`` a pair must also agree by its
    whole ``shingles``, which ``loads`` gives for a frame of nodes (``node, shingles``); these go only to the
    members that share a shard with another, and of shards with the same members one is
    searched.  A tree's members that are joined already are not joined again,
    and the links of a group make a tree of eight branches, so links are as many
    as members and no node gets many of them.  A shard beyond ``part`` members is dealt out in
    parts by a hash that ``turn`` changes, and each part's tree goes to the others' members; with more than
    ``most_parts`` of them, whose pairs would grow with their square, only members of the same part are compared.
    """
    carried = ["shingles"] if alike else []
    if alike:
        mixed = F.xxhash64("node", F.lit(1)).cast("decimal(20,0)")
        size = members.groupBy("shard").agg(F.count("*").alias("n"), F.sum(mixed).alias("who")).where("n > 1")
        size = size.groupBy("n", "who").agg(F.min("shard").alias("shard")).select("shard", "n")
    else:
        size = members.groupBy("shard").agg(F.count("*").alias("n")).where("n > 1")
    size = materialise(size, "shards")
    kept = members.join(size.hint("merge"), "shard")
    if alike:
        kept = materialise(kept, "members")
        kept = kept.join(loads(kept.select("node").distinct()).hint("merge"), "node")
    kept = kept.withColumn("parts", F.ceil(F.col("n") / part).cast("int"))
    kept = kept.withColumn("own", F.pmod(F.xxhash64("node", F.lit(turn)), F.col("parts")).cast("int"))
    few = F.lit(True) if most_parts is None else F.col("parts") <= most_parts
    # a tree goes to its own part and to every later one, whose members search it
    as_tree = kept.withColumn("to", F.explode(F.sequence(F.col("own"), F.when(few, F.col("parts") - 1).otherwise(F.col("own"))))).select("shard", F.col("own").alias("tree"), F.col("to").alias("searchers"), F.lit(0).alias("role"), "node", "print", *carried)
    as_searcher = kept.where((F.col("own") > 0) & few).withColumn("tree", F.explode(F.sequence(F.lit(0), F.col("own") - 1))).select("shard", "tree", F.col("own").alias("searchers"), F.lit(1).alias("role"), "node", "print", *carried)
    return _search(as_tree.unionByName(as_searcher), radius, alike)


def _search(cells: DataFrame, radius: int, alike: Callable[[np.ndarray, np.ndarray], bool] | None) -> DataFrame:
    """Links of every cell (``shard, tree, searchers``): a tree of its members of role 0, walked by all of them."""
    cells = cells.repartition("shard", "tree", "searchers").sortWithinPartitions("shard", "tree", "searchers", "role", "node")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell, tree, sets, nodes, loads, hits = None, BKTree(), None, [], [], {}
        out: list[tuple[int, int]] = []

        def finish() -> None:
            groups: dict[int, list[int]] = {}
            for k in range(len(nodes)):
                groups.setdefault(sets.find(k), []).append(nodes[k])
            for root, found in groups.items():
                out.extend(_branches(sorted(set(found + hits.get(root, [])))))

        for batch in batches:
            columns = [batch.column(k).to_pylist() for k in range(batch.num_columns)]
            for row in zip(*columns):
                shard, t, s, role, node, value = row[:6]
                load = unpacked(row[6]) if alike else None
                value &= WHOLE
                if cell != (shard, t, s):
                    if nodes:
                        finish()
                    cell, tree, sets, nodes, loads, hits = (shard, t, s), BKTree(), _Sets(0), [], [], {}
                seen = set()
                for k in tree.within(value, radius):
                    root = sets.find(k)
                    if root not in seen and (alike is None or alike(load, loads[k])):
                        seen.add(root)
                if role:
                    roots = sorted(seen)
                    for root in roots:
                        hits.setdefault(root, []).append(node)
                else:
                    k = tree.add(value)
                    sets.up.append(k)
                    nodes.append(node)
                    loads.append(load)
                    for root in seen:
                        sets.join(root, k)
            if len(out) > 1 << 16:
                yield pa.RecordBatch.from_pydict({"a": [x for x, _ in out], "b": [y for _, y in out]})
                out.clear()
        if nodes:
            finish()
        if out:
            yield pa.RecordBatch.from_pydict({"a": [x for x, _ in out], "b": [y for _, y in out]})

    return cells.mapInArrow(run, "a long, b long")


def prefix_pairs(nodes: DataFrame, similarity: float) -> DataFrame:
    """Pairs ``(a, b)`` of different components that may be alike by ``similarity``; none that is gets lost.

    ``nodes``: ``node, component, size, prefix``.  Two sets that are so alike have their first common member, in the
    order of all, in both prefixes.  What they share is no more than what either has from there on, so that member's
    places tell whether they can share enough; a pair is made only at members where they can.  Texts with common
    passages behind their own words, however many, thus make no pairs.
    """
    rows = nodes.select(F.posexplode("prefix").alias("at", "token"), "node", "component", "size").select("token", "node", "component", "size", (F.col("size") - F.col("at")).alias("rest"))
    rows = rows.repartition("token").sortWithinPartitions("token", "node")
    share = similarity / (1 + similarity)

    def pairs(token: np.ndarray, node: np.ndarray, component: np.ndarray, size: np.ndarray, rest: np.ndarray) -> Iterator[pa.RecordBatch]:
        edges = np.flatnonzero(np.concatenate([[True], token[1:] != token[:-1], [True]]))
        starts, ends = edges[:-1], edges[1:]
        mixed = np.minimum.reduceat(component, starts) != np.maximum.reduceat(component, starts)
        found_a, found_b, held = [], [], 0
        for start, end in zip(starts[mixed].tolist(), ends[mixed].tolist()):
            # of two the shorter one must share the larger part, so those that cannot are no first ends
            order = np.argsort(size[start:end], kind="stable") + start
            n, sizes, comps, rests = node[order], size[order], component[order], rest[order]
            last = np.searchsorted(sizes, np.floor(sizes / similarity + 1e-9), "right")  # longer ones are too long
            for k in np.flatnonzero(rests >= np.ceil(2 * sizes * share - 1e-6)).tolist():
                span = slice(k + 1, last[k])
                fits = (comps[span] != comps[k]) & (np.minimum(rests[span], rests[k]) >= np.ceil((sizes[span] + sizes[k]) * share - 1e-6))
                others = n[span][fits]
                if len(others):
                    found_a.append(np.minimum(n[k], others))
                    found_b.append(np.maximum(n[k], others))
                    held += len(others)
                if held > 1 << 16:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found_a)), pa.array(np.concatenate(found_b))], ["a", "b"])
                    found_a, found_b, held = [], [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found_a)), pa.array(np.concatenate(found_b))], ["a", "b"])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = None
        for batch in batches:
            columns = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(5)]
            if kept is not None:
                columns = [np.concatenate(c) for c in zip(kept, columns)]
            if not len(columns[0]):
                continue
            cut = int(np.searchsorted(columns[0], columns[0][-1]))  # the last token may go on in the next batch
            if cut:
                yield from pairs(*[c[:cut] for c in columns])
            kept = [c[cut:] for c in columns]
        if kept is not None:
            yield from pairs(*kept)

    found = materialise(rows.mapInArrow(run, "a long, b long").distinct(), "met")
    # beyond the prefix that ends first a set has size - prefix members; hashes that two members of a prefix share count as both
    twice = F.size("prefix") - F.size(F.array_distinct("prefix"))
    ends = nodes.select("node", "size", "prefix", (F.col("size") - F.size("prefix")).alias("beyond"), twice.alias("twice"))
    for end in ("a", "b"):
        found = found.join(ends.select(*[F.col(c).alias(end if c == "node" else f"{c}_{end}") for c in ends.columns]), end)
    common = F.size(F.array_intersect("prefix_a", "prefix_b")) + F.least("twice_a", "twice_b")
    needed = F.ceil((F.col("size_a") + F.col("size_b")) * share - 1e-6)
    return found.where(common + F.greatest("beyond_a", "beyond_b") >= needed).select("a", "b")


def exact_links(pairs: DataFrame, loads: Callable[[DataFrame], DataFrame], similarity: float) -> DataFrame:
    """Those of the pairs ``(a, b)`` whose whole ``shingles`` are alike by ``similarity``."""
    pairs = materialise(pairs, "pairs")
    ends = materialise(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "ends")
    sets = materialise(loads(ends), "sets")
    whole = pairs.join(sets.select(F.col("node").alias("a"), F.col("shingles").alias("set_a")), "a").join(sets.select(F.col("node").alias("b"), F.col("shingles").alias("set_b")), "b")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [jaccard_reaches(unpacked(x.as_py()), unpacked(y.as_py()), similarity) for x, y in zip(batch.column(2), batch.column(3))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return whole.select("a", "b", "set_a", "set_b").mapInArrow(run, "a long, b long")


def fingerprint_components(prints: DataFrame, radius: int = 2, blocks: int = 4, part: int = 2048, most: int = 200_000) -> DataFrame:
    """``doc_id, print, component_id`` of a frame of ``doc_id, print``.

    Linked fingerprints differ in ``radius`` bits or fewer; a component's id is the
    smallest doc_id in it (null where it has only null ids).  Equal fingerprints
    are one node from the start, so copies cost nothing further on.  Repeated rows stay
    repeated; no rows give none.  With up to ``most`` members of shards (2.6 MB) their
    trees are broadcast, else each is walked where it is built; the answer is the same.
    """
    prints = materialise(prints, "prints")
    nodes = materialise(prints.groupBy("print").agg(F.min("doc_id").alias("first")), "nodes")
    members = bit_shards(nodes, radius, blocks, part)
    if members.count() <= most:
        links = broadcast_links(members, radius)
    else:
        cells = members.select("shard", F.lit(0).alias("tree"), F.lit(0).alias("searchers"), F.lit(0).alias("role"), "node", "print")
        links = _search(cells, radius, None)
    labels = connected_components(links)
    named = materialise(nodes.join(labels, nodes.print == labels.node).select("print", "first", "component"), "named")
    first = named.groupBy("component").agg(F.min("first").alias("component_id"))
    linked = materialise(named.join(materialise(first, "first"), "component").select("print", "component_id"), "linked")
    table = nodes.join(linked, "print", "left").select("print", F.coalesce("component_id", "first").alias("component_id"))
    return prints.join(materialise(table, "components"), "print")


def near_duplicate_groups(docs: DataFrame, size: int = 5, similarity: float = 0.8, radius: int = 20, keys: int = 6, id_col: str = "doc_id", text_col: str = "text", part: int = 1024) -> DataFrame:
    """``doc_id, group_id`` where texts of ``similarity`` or more on shingles are one group.

    Most links are found where texts share one of ``keys`` min-hashes and BK-trees
    show their fingerprints to be within ``radius``, which joins large groups at
    little cost but can miss pairs.  What is left between their components is
    found by an exact filter on the first shingles in a common order.  A pair
    counts if its whole shingle sets agree, in both steps.
    Groups bear their smallest doc_id (null ids give none); null and empty texts are one
    group; repeated rows are copies; no rows give none; further columns are left out.
    """
    common = common_shingles(docs, size, text_col)
    rows = materialise(print_frame(docs, size, id_col, text_col, keys, similarity, common), "prints")
    nodes = materialise(rows.groupBy("node").agg(F.min("doc_id").alias("first"), F.first("print").alias("print"), F.first("mins").alias("mins"), F.first("size").alias("size"), F.first("prefix").alias("prefix")), "nodes")

    def loads(ends: DataFrame) -> DataFrame:
        return shingle_sets(docs, materialise(nodes.select("node", "first").join(ends, "node"), "needed"), size, id_col, text_col)

    members = nodes.select("node", "print", F.posexplode("mins").alias("k", "low")).select(F.struct("k", "low").alias("shard"), "node", "print")

    def alike(a: np.ndarray, b: np.ndarray) -> bool:
        return jaccard_reaches(a, b, similarity)

    quick, labels = quick_links(members, radius, alike, loads, part)
    placed = materialise(nodes.join(labels, "node", "left").select("node", F.coalesce("component", "node").alias("component"), "size", "prefix"), "placed")
    rest = materialise(exact_links(prefix_pairs(placed, similarity), loads, similarity), "links")
    labels = connected_components(quick.unionByName(rest))
    named = materialise(nodes.join(labels, "node").select("node", "first", "component"), "named")
    first = named.groupBy("component").agg(F.min("first").alias("group_id"))
    linked = materialise(named.join(materialise(first, "first"), "component").select("node", "group_id"), "linked")
    table = materialise(nodes.join(linked, "node", "left").select("node", F.coalesce("group_id", "first").alias("group_id")), "groups")
    out = materialise(rows.select("doc_id", "node").join(table, "node").select("doc_id", "group_id"), "groups")
    drop_table(rows)
    drop_table(nodes)
    drop_table(placed)
    return out


def quick_links(members: DataFrame, radius: int, alike: Callable[[np.ndarray, np.ndarray], bool], loads: Callable[[DataFrame], DataFrame], part: int = 1024, most_parts: int = 8) -> tuple[DataFrame, DataFrame]:
    """Links between many of the members that are alike, and the components they make.

    A shard beyond ``part`` members is dealt out in parts, which meet each other up to
    ``most_parts`` of them.  Beyond that they are searched on their own; one member of
    each component then stays for it, and these are dealt out anew while that leaves fewer by a tenth.
    So large groups of near copies come together in work that grows with their size; what
    is missed is left to an exact step.
    """
    links = materialise(shard_links(members, radius, alike, loads, part, most_parts), "links")
    labels, turn = connected_components(links), 0
    hot = members.groupBy("shard").agg(F.count("*").alias("n")).where(F.col("n") > part * most_parts).select("shard")
    rest = materialise(members.join(hot.hint("merge"), "shard", "left_semi"), "hot")
    before = rest.count()
    while before:
        turn += 1
        rest = rest.join(labels.hint("merge"), "node", "left").groupBy("shard", F.coalesce("component", "node").alias("component")).agg(F.min(F.struct("node", "print")).alias("one"))
        rest = materialise(rest.select("shard", "one.node", "one.print"), "hot")
        now = rest.count()
        if now * 10 > before * 9:
            break
        before = now
        links = links.unionByName(materialise(shard_links(rest, radius, alike, loads, part, most_parts, turn), "links"))
        labels = connected_components(links)
    return links, labels


def sketch_similarity(a: bytes, b: bytes, most: int) -> float:
    """Jaccard similarity from the ``most`` least distinct hashes of two sets; exact if the union has no more."""
    if a == b:
        return 1.0
    x, y = np.frombuffer(a, "<u4"), np.frombuffer(b, "<u4")
    both = np.sort(np.concatenate([x, y]))
    twice = both[1:] == both[:-1]
    union = np.concatenate([both[:1], both[1:][~twice]])[:most]
    return np.count_nonzero(both[1:][twice] <= union[-1]) / len(union) if len(union) else 1.0


def keep_one_of_each_group(docs: DataFrame, **settings) -> DataFrame:
    """``docs`` with one row of each group of :func:`near_duplicate_groups`, that of the least id.

    Of rows that share an id one stays as well, and null ids stand for themselves:
    rows are numbered in a written copy first.  All columns stay, whatever their names.
    """
    number = "_row_number"
    while number in docs.columns:
        number += "_"
    rows = materialise(docs.withColumn(number, F.monotonically_increasing_id()), "numbered")
    groups = near_duplicate_groups(rows.select(number, "text"), id_col=number, **settings).where("doc_id = group_id").select(F.col("doc_id").alias(number))
    return rows.join(groups.hint("merge"), number, "left_semi").drop(number)  # as many ids as documents: never broadcast
