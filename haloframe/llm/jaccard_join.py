"""Near-duplicate classes by n-gram Jaccard similarity: count vectors, an R-tree over them, and exact verification.

1. Each text becomes its set of n-word shingle hashes. Equal sets are one node, named by a 128-bit hash.
2. Which sets may meet. Of two linked sets, the least hashes share many members (see ``part_of_keys``); a node lists
   them as keys, keys that no other node lists are dropped by a pre-aggregated count, and so are the most frequent keys
   of each node, as many as linked sets can spare. A passage that very many documents share is thus no key of a document
   that has other content besides. Nodes with a key in common are a bucket; of buckets with equal members one stays.
3. Links to each bucket's least node are looked for first, which resolves groups of near copies without gathering them.
   Nodes of buckets that still hold several classes are bucketed anew by the rarest members of their whole sets.
4. Buckets whose nodes are of several classes go through an R-tree. Points are group counts: shingles are hashed into
   groups and counted. A bucket's points are dealt to pages of bounded size, pages are leaves of the tree's table level
   with boxes of coordinate maxima, and inside a page smaller boxes follow. A pair survives whose summed coordinate
   minima reach the overlap that a link needs; it is verified on the sets. Each node proposes its best-bounded partners
   of other classes first and further ones in later rounds, after the classes have been joined, until none is left.
5. Links' components carry the smallest doc_id back to all documents.

Sets travel only with pairs that survive the bound, and no bucket is ever gathered in one task. Shingles are compared
by 64-bit hashes inside a pair of sets. Edge cases. Null and blank texts have an empty set and are linked with nothing.
Texts shorter than a shingle are one shingle as a whole. Repeated rows are one node. Null doc_ids take part and never
are the smallest. An empty table gives an empty result; extra columns are ignored. A very long text is whole in one
worker at a time.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from haloframe.llm.anchored import keyed, with_keys
from haloframe.llm.components import connected_components
from haloframe.llm.native import fresh
from haloframe.llm.rolling import BYTE_VALUES, LOWER_VALUES, Spans, Words, chunks, lists, mix64
from haloframe.llm.scratch import materialize, release, small_side

_U = np.uint64
#: Points in a leaf of the R-tree.
LEAF = 32
#: Points of one page, the unit that a task holds.
PAGE = 1024
#: Pairs that a task remembers so as not to propose them again from its next bucket.
MEMO_PAIRS = 200_000
#: Partners that a node proposes in the first round of the tree; each later round takes this many times more.
FIRST_PARTNERS, MORE_PARTNERS = 2, 8
#: Links that one task may hold when classes are joined.
CHUNK_LINKS = 200_000


@dataclass(frozen=True)
class Similarity:
    """Linked if 100 * |A and B| >= percent * |A or B|, over ``shingle``-word shingles."""

    shingle: int = 3
    percent: int = 90
    lower: bool = True

    def linked(self, a: int, b: int, both: int) -> bool:
        return 100 * both >= self.percent * (a + b - both)

    def least_overlap(self, a, b):
        """The smallest overlap with which sets of sizes a and b link."""
        return -((-self.percent * (a + b)) // (100 + self.percent))

    def least_size(self, larger: int) -> int:
        return -(-larger * self.percent // 100)

    def spared(self, n: int) -> int:
        """Keys that a set of size n may drop, whichever they are; none where links may be that weak."""
        return n * (100 - self.percent) // 100 if self.percent > 60 else 0

    @property
    def reach(self) -> int:
        """Octaves between which the sizes of linked sets may differ."""
        return max(1, (-(-100 // self.percent) - 1).bit_length())


def shingle_sets(body: np.ndarray, offsets: np.ndarray, sim: Similarity) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of consecutive texts."""
    words = Words(body, offsets, LOWER_VALUES if sim.lower else BYTE_VALUES)
    spans = Spans(words.hash)
    grams = spans.fixed(sim.shingle)
    out = []
    for first, end in zip(words.of_doc[:-1].tolist(), words.of_doc[1:].tolist()):
        if end - first >= sim.shingle:
            out.append(np.unique(grams[first : end - sim.shingle + 1]))
        elif end > first:
            out.append(spans.hash(np.array([first]), np.array([end])))
        else:
            out.append(np.zeros(0, _U))
    return out


def part_of_keys(n: int, sim: Similarity) -> int:
    """How many of its least hashes a set of size n lists.

    Sets a <= b that link share at least least_size(b) members. So the n - least_size(n) + x least hashes of either
    have x members in common, x being what the larger set is given here, rounding aside, and each set may then drop
    ``spared(n)`` = x - 2 keys by any order that is the same for all: one of the common keys stays in both.
    """
    least = sim.least_size(n)
    if least == n and sim.least_size(n + 1) > n:
        return 0  # a set of this size links only with its equals
    return min(n, n - least + sim.spared(n) + 2)


def node_id(hashes: np.ndarray) -> bytes:
    """A 128-bit name of a set of shingle hashes."""
    size = np.array([len(hashes)], _U)
    sums = [np.add.reduce(mix64(hashes + _U(k))) for k in (1, 11)]
    return b"".join(mix64(np.array([s], _U) + mix64(size + _U(k))).astype("<u8").tobytes() for k, s in enumerate(sums))


def octave(n: int) -> int:
    """Binary logarithm of the number of groups for a set of size n: one to two groups a member, up to a bound."""
    return min(12, max(3, n.bit_length()))


def count_vector(hashes: np.ndarray, groups: int) -> bytes:
    """Group counts, in as few bytes each as the largest needs."""
    counts = np.bincount((hashes & _U(groups - 1)).astype(np.int64), minlength=groups)
    most = int(counts.max())
    return counts.astype("u1" if most < 1 << 8 else "<u2" if most < 1 << 16 else "<u4").tobytes()


def points_of(vectors: list[bytes], octave: int) -> np.ndarray:
    """The group counts of sets of one octave, a row each."""
    if all(len(v) == 1 << octave for v in vectors):
        return np.frombuffer(b"".join(vectors), "u1").reshape(len(vectors), -1)
    return np.stack([np.frombuffer(v, f"<u{len(v) >> octave}").astype("<u4") for v in vectors])


def _nodes(docs: DataFrame, sim: Similarity) -> DataFrame:
    """(doc_id, th, n, node, keys) per document; node is null for an empty set."""
    names = ["doc_id", "th", "n", "node", "keys"]

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, end, body, offsets in chunks(batch, "body"):
                sets = shingle_sets(body, offsets, sim)
                part = batch.slice(row, end - row)
                keys = [s[: part_of_keys(len(s), sim)].view(np.int64) for s in sets]
                node = [node_id(s) if len(s) else None for s in sets]
                at = np.append(0, np.cumsum([len(k) for k in keys]))
                cols = [part.column(0), part.column(1), pa.array([len(s) for s in sets], pa.int64()), pa.array(node, pa.binary()), lists(np.concatenate(keys), at, pa.int64())]
                yield pa.RecordBatch.from_arrays(cols, names=names)

    return materialize(keyed(docs).mapInArrow(emit, "doc_id bigint, th bigint, n bigint, node binary, keys array<bigint>"), "sets")


def _buckets(keys: DataFrame, spare: Column, nodes: DataFrame) -> DataFrame:
    """(key, size, least, node): the nodes that share a key and the least of them, once for each distinct set of nodes.

    ``keys`` has tag, n and key, ``nodes`` has node, tag and n; each node drops its ``spare`` most frequent keys. A tag
    is 64 bits of a node: of nodes that agree in tag and n each gets the keys of all, which adds candidates and loses
    none. Repeated rows count in a key's frequency, which makes the order of keys another one, not a wrong one.
    """
    often = materialize(keys.groupBy("key").agg(F.count(F.lit(1)).alias("df")).where("df > 1").select(F.col("key").alias("key_"), "df"), "often")
    shared = keys.join(often, F.col("key") == F.col("key_")).select("tag", "n", "df", "key")
    listed = shared.groupBy("tag", "n").agg(F.collect_set(F.struct("df", "key")).alias("ks"))
    spare = F.greatest(spare, F.lit(0)).cast("int")
    rest = listed.where(F.size("ks") > spare).select("tag", "n", F.slice(F.sort_array("ks", asc=False), spare + 1, F.size("ks")).alias("ks"))
    named = rest.join(nodes.select("node", F.col("tag").alias("t"), F.col("n").alias("m")), (F.col("tag") == F.col("t")) & (F.col("n") == F.col("m")))
    kept = materialize(named.select("node", F.explode("ks.key").alias("key")), "kept")
    members = kept.groupBy("key").agg(F.count(F.lit(1)).alias("size"), F.bit_xor(F.xxhash64("node")).alias("x"), F.bit_xor(F.xxhash64("node", F.lit(1))).alias("y"), F.min("node").alias("least"))
    once = materialize(members.where("size > 1").groupBy("size", "x", "y").agg(F.min(F.struct("key", "least")).alias("of")).select(F.col("of.key").alias("key_"), "size", "of.least"), "once")
    out = materialize(kept.join(small_side(once, "4"), F.col("key") == F.col("key_")).select("key", "size", "least", "node"), "buckets")
    release(often, kept, once)
    return out


def listed_buckets(nodes: DataFrame, unique: DataFrame, sim: Similarity) -> DataFrame:
    """Buckets of all nodes, by the keys that they list."""
    tagged = unique.select("node", F.xxhash64("node").alias("tag"), "n")
    keys = nodes.select(F.xxhash64("node").alias("tag"), "n", F.explode("keys").alias("key"))
    return _buckets(keys, F.expr(f"cast(n as bigint) * {100 - sim.percent} div 100" if sim.percent > 60 else "0"), tagged)


def whole_buckets(opened: DataFrame, sets: DataFrame, sim: Similarity) -> DataFrame:
    """Buckets of the nodes of ``opened`` by their whole sets: each keeps the rarest members that no partner can do without.

    Linked sets share least_size(larger) members at least, so each may drop all but its n - least_size(n) + 2 rarest.
    """
    mine = materialize(opened.select(F.col("node").alias("m")).distinct(), "open")  # some bytes a node, until the end
    tagged = sets.select("node", F.xxhash64("node").alias("tag"), F.col("n").cast("int").alias("n"), "hashes").join(small_side(mine, "2"), F.col("node") == F.col("m"), "left_semi")
    return _buckets(tagged.select("tag", "n", F.explode("hashes").alias("key")), F.expr(f"(cast(n as bigint) * {sim.percent} + 99) div 100 - 2"), tagged)


def _folded(points: np.ndarray, groups: int) -> np.ndarray:
    """Group counts over fewer groups."""
    if points.shape[1] == groups:
        return points
    return points.reshape(len(points), -1, groups).sum(axis=1, dtype=np.uint32)


def _possible(n: int, m: int, x: bytes, y: bytes, o: int, p: int, sim: Similarity) -> bool:
    """Whether sets of sizes n and m with these count vectors may link."""
    a, b = points_of([x], o), points_of([y], p)
    groups = min(a.shape[1], b.shape[1])
    return int(np.minimum(_folded(a, groups), _folded(b, groups)).sum(dtype=np.int64)) >= sim.least_overlap(n, m)


def _both(pairs: DataFrame, sets: DataFrame, *cols: str) -> DataFrame:
    """(a, b) and columns of both sets, named with _a and _b; ``pairs`` is a written table.

    While the pairs are few, they go to where the sets are, and only the sets of pairs move.
    """
    few = small_side(pairs, "4")
    left = sets.select(F.col("node").alias("m"), *[F.col(c).alias(f"{c}_a") for c in cols]).join(few, F.col("m") == F.col("a")).drop("m")
    right = sets.select(F.col("node").alias("m"), *[F.col(c).alias(f"{c}_b") for c in cols]).join(few, F.col("m") == F.col("b"))
    right = right.select(F.col("a").alias("a_"), F.col("b").alias("b_"), *[f"{c}_b" for c in cols])
    joined = left.join(right, (F.col("a") == F.col("a_")) & (F.col("b") == F.col("b_")))
    return joined.select("a", "b", *[f"{c}_{side}" for c in cols for side in "ab"])


def bounded(pairs: DataFrame, sets: DataFrame, sim: Similarity) -> DataFrame:
    """Pairs (a, b) whose summed coordinate minima reach the overlap of a link."""

    def bound(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = zip(*(c.to_pylist() for c in batch.columns[2:]))
            yield batch.select(["a", "b"]).take(pa.array([i for i, r in enumerate(rows) if _possible(*r, sim)], pa.int64()))

    out = materialize(_both(pairs, sets, "n", "vec", "oct").mapInArrow(bound, "a binary, b binary"), "bounded")
    release(pairs)
    return out


def verified(pairs: DataFrame, sets: DataFrame, sim: Similarity) -> DataFrame:
    """Pairs (a, b) that link, counted on their sets."""
    shared = F.size(F.array_intersect("hashes_a", "hashes_b"))
    counted = _both(pairs, sets, "n", "hashes").select("a", "b", "n_a", "n_b", shared.cast("long").alias("shared"))
    linked = F.col("shared") * 100 >= (F.col("n_a") + F.col("n_b") - F.col("shared")) * sim.percent
    out = materialize(counted.where(linked).select("a", "b").distinct(), "links")
    release(pairs)
    return out


class Page:
    """A leaf page of the tree: points of one octave in rising order of node, under boxes of LEAF points each."""

    def __init__(self, octave: int, rows: list[tuple]):
        nodes, labels, sizes, vectors = zip(*rows)
        self.nodes, self.labels = np.array(nodes, object), np.array(labels, object)
        self.sizes = np.array(sizes, np.int64)
        self.points = points_of(vectors, octave)
        self.order = np.argsort(self.sizes, kind="stable")

    def at(self, groups: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(points, their sizes, box maxima, box least sizes) over ``groups`` groups, in order of size."""
        points = _folded(self.points, groups)[self.order]
        sizes = self.sizes[self.order]
        cut = np.arange(0, len(points), LEAF)
        return points, sizes, np.maximum.reduceat(points, cut, axis=0), sizes[cut]

    def surviving(self, other: "Page", sim: Similarity, first: int, last: int) -> tuple[list[int], list[int], bool]:
        """(places here, places there, whether there are more): for each point here, its best-bounded partners.

        Partners number ``first`` to ``last`` in order of falling bound, of them those of another class. With itself,
        a page gives each pair once.
        """
        groups = min(self.points.shape[1], other.points.shape[1])
        mine = _folded(self.points, groups)
        points, sizes, boxes, least = other.at(groups)
        here, there, more = [], [], False
        for i in range(len(self.nodes)):
            q, n = mine[i], int(self.sizes[i])
            hit = np.flatnonzero(np.minimum(boxes, q).sum(axis=1, dtype=np.int64) >= sim.least_overlap(n, least))
            if not len(hit):
                continue
            at = (hit[:, None] * LEAF + np.arange(LEAF)).ravel()
            at = at[at < len(points)]
            sums = np.minimum(points[at], q).sum(axis=1, dtype=np.int64)
            ok = sums >= sim.least_overlap(n, sizes[at])
            at, sums = other.order[at[ok]], sums[ok]
            if self is other:
                ok = at < i
                at, sums = at[ok], sums[ok]
            if len(at) <= first:
                continue
            more |= len(at) > last
            at = at[np.lexsort((at, -sums))][first:last]
            at = at[other.labels[at] != self.labels[i]]
            here += [i] * len(at)
            there += at.tolist()
        return here, there, more


PAIRS = "a binary, b binary, more boolean"
#: Where a point lies, and what it is.
PLACE, POINT = ["key", "oct", "page"], ["node", "label", "n", "vec"]
#: Two pages of a bucket, or one page twice.
PAGES = [*PLACE, "oct2", "page2"]


def _proposed(pairs: Iterator[tuple[Page, Page]], sim: Similarity, first: int, last: int) -> Iterator[pa.RecordBatch]:
    more, seen = False, set()

    def out(a: list, b: list, flag: bool) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary()), pa.array([flag] * len(a), pa.bool_())], names=["a", "b", "more"])

    for x, y in pairs:
        here, there, beyond = x.surviving(y, sim, first, last)
        more |= beyond
        fresh_pairs = [p for p in zip(x.nodes[here].tolist(), y.nodes[there].tolist()) if p not in seen]
        if len(seen) + len(fresh_pairs) > MEMO_PAIRS:
            seen.clear()
        seen.update(fresh_pairs[:MEMO_PAIRS])
        for at in range(0, len(fresh_pairs), 10_000):
            yield out(*zip(*fresh_pairs[at : at + 10_000]), False)
    if more:
        yield out([None], [None], True)


def _groups(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[tuple[tuple, list[tuple]]]:
    """(first ``width`` columns, rest of the rows) of consecutive rows; of rows with one node one is kept."""
    now, held = None, []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns)):
            if row[:width] != now:
                if held:
                    yield now, held
                now, held = row[:width], []
            if not held or held[-1][0] != row[width]:
                held.append(row[width:])
    if held:
        yield now, held


def _boxes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("key", pa.int64()), ("oct", pa.int32()), ("page", pa.int32()), ("least", pa.int64()), ("box", pa.binary())])
    for at, rows in _groups(batches, 3):
        page = Page(at[1], rows)
        values = (*at, int(page.sizes.min()), page.points.max(axis=0).tobytes())
        yield pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip(values, schema)], schema=schema)


def placed_points(opened: DataFrame, sets: DataFrame) -> DataFrame:
    """(key, oct, page, node, label, n, vec): the points of ``opened`` (key, size, node, label), dealt to pages.

    A bucket stays open as a whole and keeps its size, so its pages hold the same nodes in every round.
    """
    points = sets.select(F.col("node").alias("m"), F.col("n").cast("int").alias("n"), "oct", "vec")
    page = F.pmod(F.xxhash64("node"), F.ceil(F.col("size") / PAGE)).cast("int").alias("page")
    return materialize(points.join(small_side(opened, "5"), F.col("node") == F.col("m")).select("key", "oct", page, *POINT), "points")


def meeting_pages(rows: DataFrame, sim: Similarity) -> DataFrame | None:
    """(key, oct, page, oct2, page2): different pages of a bucket that may hold a link; None if no bucket has several.

    The table level of the tree: boxes of pages that share their key, and of them the pairs whose boxes touch.
    """
    at = F.struct("oct", "page")
    spread = rows.groupBy("key").agg(F.min(at).alias("lo"), F.max(at).alias("hi")).where("lo <> hi").select(F.col("key").alias("key_"))
    spread = materialize(spread, "spread")
    several = materialize(rows.join(spread, F.col("key") == F.col("key_"), "left_semi").select(*PLACE, *POINT), "several")
    release(spread)
    if several.isEmpty():
        release(several)
        return None
    dealt = several.repartition(*PLACE).sortWithinPartitions(*PLACE, "node")
    boxes = materialize(dealt.mapInArrow(_boxes, "key bigint, oct int, page int, least bigint, box binary"), "boxes")
    other = boxes.select(*[F.col(c).alias(f"{c}2") for c in boxes.columns])
    before = (F.col("oct") < F.col("oct2")) | ((F.col("oct") == F.col("oct2")) & (F.col("page") < F.col("page2")))
    meet = boxes.join(other, (F.col("key") == F.col("key2")) & before & (F.col("oct2") - F.col("oct") <= sim.reach))

    def touching(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = zip(*(c.to_pylist() for c in batch.columns[5:]))
            yield batch.select(range(5)).take(pa.array([i for i, r in enumerate(rows) if _possible(*r, sim)], pa.int64()))

    near = materialize(meet.select(*PAGES, "least", "least2", "box", "box2", F.col("oct").alias("o"), F.col("oct2").alias("p")).mapInArrow(touching, "key bigint, oct int, page int, oct2 int, page2 int"), "near")
    release(several, boxes)
    return near


def tree_pairs(rows: DataFrame, near: DataFrame | None, sim: Similarity, first: int, last: int) -> DataFrame:
    """(a, b, more): surviving pairs of different classes in ``rows``, inside pages and between those of ``near``; one
    row of nulls with ``more`` from each task that has partners beyond number ``last``."""
    met = rows.select(*PLACE, F.col("oct").alias("oct2"), F.col("page").alias("page2"), F.lit(0).alias("side"), *POINT)
    if near is not None:
        few = small_side(near, "5")
        mine = rows.select(F.col("key").alias("k_"), F.col("oct").alias("o_"), F.col("page").alias("p_"), *POINT)
        for k, (o, p) in enumerate((("oct", "page"), ("oct2", "page2"))):
            side = few.join(mine, (F.col("key") == F.col("k_")) & (F.col(o) == F.col("o_")) & (F.col(p) == F.col("p_")))
            met = met.unionByName(side.select(*PAGES, F.lit(k).alias("side"), *POINT))

    def survivors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs() -> Iterator[tuple[Page, Page]]:
            left = None
            for place, held in _groups(batches, 6):
                if place[1:3] == place[3:5]:
                    if len(held) > 1:
                        page = Page(place[1], held)
                        yield page, page
                elif place[5] == 0:
                    left = place[:5], Page(place[1], held)
                elif left and left[0] == place[:5]:
                    yield left[1], Page(place[3], held)

        return _proposed(pairs(), sim, first, last)

    return materialize(met.repartition(*PAGES).sortWithinPartitions(*PAGES, "side", "node").mapInArrow(survivors, PAIRS), "proposed")


def _merged(classes: DataFrame | None, links: DataFrame) -> DataFrame:
    """(node, component) of ``classes`` after further links; a class enters as its star, not by the links that made it."""
    edges = links
    if classes is not None:
        edges = classes.where("node <> component").select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(links)
    out = connected_components(edges, "classes", CHUNK_LINKS)
    release(classes, links)
    return out


def _opened(buckets: DataFrame, classes: DataFrame) -> DataFrame:
    """(key, size, node, label): buckets whose nodes are of several classes; each round reads less."""
    named = classes.select(F.col("node").alias("m"), "component")
    seen = buckets.join(small_side(named, "4"), F.col("node") == F.col("m"), "left").select("key", "size", "node", F.coalesce("component", "node").alias("label"))
    seen = materialize(seen, "labelled")
    mixed = seen.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi").select(F.col("key").alias("key_"))
    mixed = materialize(mixed, "mixed")
    out = materialize(seen.join(mixed, F.col("key") == F.col("key_"), "left_semi"), "opened")
    release(seen, mixed)
    return out


def _stars(buckets: DataFrame, sets: DataFrame, sim: Similarity) -> DataFrame:
    """Links of nodes to the least node of a bucket."""
    stars = materialize(buckets.where("node <> least").select(F.col("node").alias("a"), F.col("least").alias("b")).distinct(), "stars")
    return verified(bounded(stars, sets, sim), sets, sim)


def all_classes(buckets: DataFrame, sets: DataFrame, sim: Similarity) -> DataFrame:
    """(node, component): classes of all links among nodes that share a bucket; a node without a link has no row."""
    classes = _merged(None, _stars(buckets, sets, sim))
    opened = _opened(buckets, classes)
    if opened.isEmpty():
        return classes
    buckets = whole_buckets(opened, sets, sim)
    release(opened)
    classes = _merged(classes, _stars(buckets, sets, sim))
    opened = _opened(buckets, classes)
    release(buckets)
    first, last, done = 0, FIRST_PARTNERS, opened.isEmpty()
    rows = None if done else placed_points(opened, sets)
    near = None if done else meeting_pages(rows, sim)
    while not done:
        found = tree_pairs(rows, near, sim, first, last)
        pairs = materialize(found.where("not more").select("a", "b").distinct(), "pairs")
        done = found.where("more").isEmpty()
        release(found)
        links = verified(pairs, sets, sim)
        if links.isEmpty():  # classes and open buckets stay as they are
            release(links)
        else:
            classes = _merged(classes, links)
            if not done:
                before, opened = opened, _opened(opened.drop("label"), classes)
                release(before, rows)
                done = opened.isEmpty()
                rows = None if done else placed_points(opened, sets)
        first, last = last, last * MORE_PARTNERS
    release(*(df for df in (opened, rows, near) if df is not None))
    return classes


def jaccard_components(docs: DataFrame, sim: Similarity = Similarity()) -> DataFrame:
    """(doc_id, th, n_shingles, component_id, class_id) per row of ``docs`` (doc_id, text).

    th identifies the text; class_id names the class also where doc_ids are null, and is null for an empty set.
    """
    nodes = _nodes(docs, sim)
    unique = nodes.where("node is not null").groupBy("node").agg(F.min(F.struct("doc_id", "th")).alias("rep"), F.min("doc_id").alias("least_id"), F.first("n").alias("n"))
    unique = materialize(unique.select("node", "n", F.col("rep.doc_id").alias("doc_id_"), F.col("rep.th").alias("th_"), "least_id"), "unique")
    buckets = listed_buckets(nodes, unique, sim)
    asked = buckets.select(F.col("node").alias("m")).distinct()
    placed = materialize(unique.join(asked, F.col("node") == F.col("m"), "left_semi").select("node", "doc_id_", "th_"), "placed")

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, last = ["node", "n", "oct", "vec", "hashes"], None
        for batch in batches:
            for row, end, body, offsets in chunks(batch, "body"):
                rows = []
                for node, s in zip(batch.column(0).slice(row, end - row).to_pylist(), shingle_sets(body, offsets, sim)):
                    if node != last:  # repeated rows arrive side by side
                        rows.append((node, len(s), octave(len(s)), count_vector(s, 1 << octave(len(s))), s.view(np.int64)))
                    last = node
                kinds = [pa.binary(), pa.int64(), pa.int32(), pa.binary(), pa.list_(pa.int64())]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)] if rows else [pa.array([], k) for k in kinds], names=names)

    wanted = with_keys(keyed(docs), small_side(placed, "3"), "inner").select("node", "body")
    sets = materialize(wanted.mapInArrow(describe, "node binary, n bigint, oct int, vec binary, hashes array<bigint>"), "hashes")
    components = all_classes(buckets, sets, sim)
    label = components.select(F.col("node").alias("m"), F.col("component").alias("label"))
    labelled = unique.join(label, F.col("node") == F.col("m"), "left").select("node", "least_id", F.coalesce("label", "node").alias("label"))
    names = labelled.groupBy("label").agg(F.min("least_id").alias("component_id")).withColumnRenamed("label", "l")
    named = labelled.join(names, F.col("label") == F.col("l")).select(F.col("node").alias("node_"), "component_id", F.col("label").alias("class_id"))
    named = materialize(named, "named")
    release(sets, buckets, unique, placed, components)
    out = nodes.join(named, F.col("node") == F.col("node_"), "left")
    return out.select("doc_id", "th", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"), "class_id")


def one_of_each_class(docs: DataFrame, sim: Similarity = Similarity(5, 80)) -> DataFrame:
    """``docs`` without near duplicates: of each class the row of least (doc_id, text hash) stays, null ids last.

    Rows with an empty set all stay. Rows equal in doc_id and text are one document, of which one row stays.
    """
    (key,) = fresh(docs, "_th")
    found = jaccard_components(docs.select("doc_id", "text"), sim)
    order = F.struct(F.col("doc_id").isNull().alias("unknown"), F.col("doc_id").alias("doc_id"), F.col("th").alias("th"))
    first = found.where(F.col("class_id").isNotNull()).groupBy("class_id").agg(F.min(order).alias("r")).select(F.col("class_id").alias("c"), F.col("r.doc_id").alias("doc_id_"), F.col("r.th").alias("th_"))
    known = found.join(first, F.col("class_id") == F.col("c"))
    others = known.where(~(F.col("doc_id").eqNullSafe(F.col("doc_id_")) & (F.col("th") == F.col("th_"))))
    gone = materialize(others.select(F.col("doc_id").alias("doc_id_"), F.col("th").alias("th_")).distinct(), "gone")
    marked = docs.withColumn(key, F.xxhash64(F.coalesce(F.col("text"), F.lit(""))))

    def meets(left: DataFrame, right: DataFrame, how: str) -> DataFrame:
        return left.join(right, left["doc_id"].eqNullSafe(right["doc_id_"]) & (left[key] == right["th_"]), how)

    kept = meets(marked, small_side(gone, "2"), "left_anti")
    twice = known.groupBy("doc_id", "th").count().where("count > 1")
    twins = materialize(twice.select(F.col("doc_id").alias("doc_id_"), F.col("th").alias("th_")), "twins")
    if not twins.isEmpty():
        side = small_side(twins, "2")
        kept = meets(kept, side, "left_anti").unionByName(meets(kept, side, "left_semi").dropDuplicates(["doc_id", key]))
    return kept.select(*docs.columns)


def op8_jaccard_join(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return jaccard_components(docs).select("doc_id", "n_shingles", "component_id")


#: Exact pairs are feasible here because only pairs within the size bound that share a shingle are counted.
SQL = {
    "op8_jaccard_join": """
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) END) AS g FROM d),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n, md5(string_agg(g, '|' ORDER BY g)) AS h FROM s GROUP BY doc_id),
r AS MATERIALIZED (SELECT h, min(doc_id) AS rep, any_value(n) AS n FROM n GROUP BY h),
p AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM (SELECT doc_id, g FROM s SEMI JOIN r ON doc_id = rep) a
    JOIN (SELECT doc_id, g FROM s SEMI JOIN r ON doc_id = rep) b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS MATERIALIZED (SELECT p.a, p.b FROM p JOIN r x ON p.a = x.rep JOIN r y ON p.b = y.rep WHERE 100 * shared >= 90 * (x.n + y.n - shared)),
u AS MATERIALIZED (SELECT a, b FROM e UNION SELECT b, a FROM e),
c(node, root) AS (SELECT rep, rep FROM r UNION SELECT u.b, c.root FROM c JOIN u ON c.node = u.a),
k AS (SELECT node, min(root) AS component_id FROM c GROUP BY node)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, coalesce(k.component_id, d.doc_id) AS component_id
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN r ON n.h = r.h LEFT JOIN k ON r.rep = k.node"""
}
