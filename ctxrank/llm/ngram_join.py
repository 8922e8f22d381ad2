"""Similarity join on word 5-grams: count-vector R-trees over families of documents.

A document is the set of its distinct 5-word shingles (hashed to 64 bits). Two documents link at Jaccard >= 0.8.
Shingles are hashed into groups; the counts per group are a point, and the overlap of two sets is at most the sum over
groups of the smaller count. Points are packed into an R-tree whose nodes keep coordinate maxima and size bounds, so
pairs of nodes, level by level, then pairs of points are discarded when the summed minima cannot reach the overlap
that the threshold asks for. What survives is verified on the shingle sets themselves. Larger sets have more groups, and
a tree folds its points to the fewest groups among them.

One tree over a whole corpus would compare nearly everything with everything, because points of unrelated texts lie
close together in that many dimensions. So trees are built inside families that lose no link: linked sets share one of
their first n - ceil(0.8 n) + 1 shingles (tokens) under any common order of shingles (prefix filtering). The order puts
common shingles last; which are common is counted over all documents, and only affects speed.

Groups of copies need no pairs. Equal sets are one class. Every set is compared with one leader, the least id that most
of its tokens lead to, and sets linked that way form components. A token whose members then have one component is
settled. The others are dealt into families by their most frequent component: a pair of different components that share
a token stands in one family, and one of the two is outside the family's component. Members outside it are compared with
all members of like size, in tiles of bounded bytes: first points through trees, then the sets of members that
have a possible partner. A tile gives links that join components, one for each two components at most, so the rows that
any step makes grow with its members and not with their pairs.

Cases: null and empty texts, and texts without words, have an empty set and link with nothing; texts of fewer than
five words have one shingle; a null doc_id is never a link target and has no component; rows that repeat a doc_id are
all of that document, which links by each of its texts; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise
from .components import components
from .words import Words, slices

WORDS = 5
NUM, DEN = 80, 100  # link when DEN * intersection >= NUM * union
GROUPS = 64  # groups of a set of up to 1,024 shingles; for larger ones a power of two of at least a 16th of the shingles
COUNT = "<u4"  # a coordinate: shingles of a group
FAN = 8  # points of a leaf, children of a node
CLASS_STEP = 1.26  # sizes of a class differ by this factor at most, so linked sets are in the same or neighbouring classes
TILE = 1024  # members of a tile at most
TILE_BYTES = 1 << 22  # of shingle sets in a tile, about
COMMON_SHINGLES = 1 << 19  # shingles ordered last at most
COMMON_LEAST = 4  # documents of a shingle that is ordered last, at least
CHUNK = 5_000_000  # shingles counted at a time
ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0xD6E8FEB86659FD93)]


def shingle_batch(column: pa.Array) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text of a binary column."""
    from xxhash import xxh3_64_intdigest

    found = Words(column, lower=True)
    h = np.fromiter(map(xxh3_64_intdigest, found.table), np.uint64, len(found.table))[found.codes]
    n = max(0, len(h) - WORDS + 1)
    x = h[:n] * ODD[0]
    for k in range(1, WORDS):
        x = x + h[k : n + k] * ODD[k]
    x = (x ^ (x >> np.uint64(32))) * ODD[4]
    x ^= x >> np.uint64(29)
    out = []
    for at, end in itertools.pairwise(found.starts.tolist()):
        if end - at >= WORDS:
            out.append(np.unique(x[at : end - WORDS + 1]))
        elif end == at:
            out.append(np.empty(0, np.uint64))
        else:
            # The whole sequence is one shingle; its length keeps it apart from others.
            one = np.array([end - at], np.uint64)
            for k in range(end - at):
                one = one * ODD[0] + h[at + k : at + k + 1] * ODD[k]
            out.append(one ^ (one >> np.uint64(31)))
    return out


def raw_texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("binary").alias("raw"))


def profile(docs: DataFrame) -> DataFrame:
    """Rows (id, n, digest) of documents, and rows (shingle, count) of shingles that a task meets again."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_128_digest

        held, size = [], 0

        def counted() -> pa.RecordBatch:
            every = np.concatenate(held)
            held.clear()
            every.sort()
            values, more = np.unique(every[1:][every[1:] == every[:-1]], return_counts=True)
            k = len(values)
            return pa.RecordBatch.from_arrays([pa.array(values.view(np.int64)), pa.array(more.astype(np.int64) + 1), pa.nulls(k, pa.binary()), pa.array(np.zeros(k, bool))], names)

        names = ["id", "n", "digest", "is_doc"]
        for part in slices(batches):
            sets = shingle_batch(part.column("raw"))
            yield pa.RecordBatch.from_arrays([part.column("id"), pa.array([len(s) for s in sets], pa.int64()), pa.array([xxh3_128_digest(s.tobytes()) for s in sets], pa.binary()), pa.array(np.ones(len(sets), bool))], names)
            held += sets
            size += sum(map(len, sets))
            if size > CHUNK:
                yield counted()
                size = 0
        if held:
            yield counted()

    return raw_texts(docs).mapInArrow(run, "id long, n long, digest binary, is_doc boolean")


def common_shingles(profiled: DataFrame) -> np.ndarray:
    """At most COMMON_SHINGLES shingles, by rising count; a bounded hint for the order."""
    counts = materialise(profiled.where(~F.col("is_doc")).groupBy("id").agg(F.sum("n").alias("c")).where(F.col("c") >= COMMON_LEAST), "common")
    # Of bins of like counts the highest ones that fit, and of the next one as many as there is room for.
    binned = counts.withColumn("bin", F.floor(F.log2("c") * 16))
    room, taken, border = COMMON_SHINGLES, [], None
    for r in sorted(binned.groupBy("bin").count().collect(), reverse=True):
        if r["count"] > room:
            border = r.bin
            break
        taken.append(r.bin)
        room -= r["count"]
    top = binned.where(F.col("bin") >= (min(taken) if taken else 1 << 20)).drop("bin")
    if border is not None:
        top = top.unionByName(binned.where(F.col("bin") == border).drop("bin").limit(room))
    rows = top.toPandas()
    discard(counts)
    return rows.sort_values(["c", "id"]).id.to_numpy(np.int64).view(np.uint64)


def group_counts(shingles: np.ndarray) -> np.ndarray:
    """Counts of a set's shingles by their highest bits, so that neighbouring groups fold into one of half as many."""
    groups = max(GROUPS, 1 << max(0, (len(shingles) - 1) // 16).bit_length())
    return np.bincount((shingles >> np.uint64(65 - groups.bit_length())).astype(np.int64), minlength=groups)


def folded(points: list[bytes]) -> np.ndarray:
    """Points with as many groups as the coarsest of them has."""
    sizes = np.fromiter(map(len, points), np.int64, len(points)) // np.dtype(COUNT).itemsize
    groups = int(sizes.min())
    if (sizes == groups).all():
        return np.frombuffer(b"".join(points), COUNT).reshape(-1, groups).astype(np.int64)
    return np.stack([np.frombuffer(p, COUNT).reshape(groups, -1).sum(axis=1, dtype=np.int64) for p in points])


def prefix_of(shingles: np.ndarray, by_hash: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(rare, common) shingles of a set's prefix: rare ones come first, common ones by rising count."""
    n = len(shingles)
    first = n - (NUM * n + DEN - 1) // DEN + 1 if n else 0
    if not len(by_hash):
        return shingles[:first], shingles[:0]
    i = np.minimum(np.searchsorted(by_hash, shingles), len(by_hash) - 1)
    hit = by_hash[i] == shingles
    light = shingles[~hit][:first]
    return light, shingles[hit][np.argsort(rank[i[hit]])][: first - len(light)]


def prefixes(docs: DataFrame, common: np.ndarray) -> DataFrame:
    """(id, n, point, rare, common): the group counts and the prefix of each set under the common order."""
    rank = np.argsort(common, kind="stable")
    by_hash = common[rank]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            sets = shingle_batch(part.column("raw"))
            points = [group_counts(s).astype(COUNT).tobytes() for s in sets]
            split = [prefix_of(s, by_hash, rank) for s in sets]
            arrays = [part.column("id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(points, pa.binary()), *[pa.array([p[i].view(np.int64) for p in split], pa.list_(pa.int64())) for i in (0, 1)]]
            yield pa.RecordBatch.from_arrays(arrays, ["id", "n", "point", "rare", "common"])

    return raw_texts(docs).mapInArrow(run, "id long, n long, point binary, rare array<long>, common array<long>")


def shared_blocks(prefixed: DataFrame) -> DataFrame:
    """(token, id, n, leader, leader_n) of the tokens that several ids share; leader is the least of them.

    Leaders are aggregated map-side. Those of common tokens, whose number is bounded, are broadcast, so a token that a
    third of all documents share never meets in one task.
    """
    rare = prefixed.select(F.explode("rare").alias("token"), "id", "n")
    often = prefixed.select(F.explode("common").alias("token"), "id", "n")

    def leaders(rows: DataFrame) -> DataFrame:
        least = rows.groupBy("token").agg(F.min(F.struct("id", "n")).alias("least"), F.max("id").alias("last"))
        return least.where("least.id < last").select("token", F.col("least.id").alias("leader"), F.col("least.n").alias("leader_n"))

    return rare.join(leaders(rare).hint("merge"), "token").unionByName(often.join(F.broadcast(leaders(often)), "token"))


def enough(c, na, nb):
    """Whether sets that share c prefix shingles may link: whichever prefix ends first, its set has ceil(0.8 n) - 1 more."""
    rest = F.greatest(F.ceil(na * NUM / DEN), F.ceil(nb * NUM / DEN)) - 1
    return ((DEN + NUM) * (c + rest) >= NUM * (na + nb)) & (DEN * na >= NUM * nb) & (DEN * nb >= NUM * na)


def leader_pairs(blocks: DataFrame) -> DataFrame:
    """(a, b): each id beside the leader that most of its tokens lead to, if they may link; at most one row per id."""
    led = blocks.where("id <> leader").groupBy("id", "leader").agg(F.count(F.lit(1)).alias("c"), F.first("n").alias("n"), F.first("leader_n").alias("leader_n"))
    best = led.groupBy("id").agg(F.max_by(F.struct("leader", "c", "n", "leader_n"), F.struct("c", -F.col("leader"))).alias("x"))
    return best.where(enough(F.col("x.c"), F.col("x.n"), F.col("x.leader_n"))).select(F.col("x.leader").alias("a"), F.col("id").alias("b"))


def shingle_sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, shingles) of the documents in ``ids``."""
    wanted = raw_texts(docs).join(ids.hint("shuffle_hash"), "id", "left_semi")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, 256):
            yield pa.RecordBatch.from_arrays([part.column("id"), pa.array([s.tobytes() for s in shingle_batch(part.column("raw"))], pa.binary())], ["id", "shingles"])

    return wanted.mapInArrow(run, "id long, shingles binary")


def verify(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The (a, b) of ``pairs`` that link."""
    left = sets.select(F.col("id").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("id").alias("b"), F.col("shingles").alias("sb"))
    both = pairs.select("a", "b").join(right, "b").join(left, "a")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = []
            sa, sb = batch.column("sa"), batch.column("sb")
            for i in range(batch.num_rows):
                x, y = (np.frombuffer(c[i].as_buffer(), dtype=np.uint64) for c in (sa, sb))
                if len(x) > len(y):
                    x, y = y, x
                at = np.minimum(np.searchsorted(y, x), len(y) - 1)
                good.append(bool(links(int((y[at] == x).sum()), len(x), len(y))))
            keep = pa.array(good, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], ["a", "b"])

    return both.select("a", "b", "sa", "sb").mapInArrow(run, "a long, b long")


def links(overlap, a, b):
    """Whether sets of sizes a and b that share ``overlap`` shingles link."""
    return DEN * overlap >= NUM * (a + b - overlap)


def reachable(overlap: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether sets of sizes a and b with at most this overlap may link: o / (a + b - o) >= NUM / DEN."""
    return (DEN + NUM) * overlap >= NUM * (a + b)


class Tree:
    """An R-tree over points. ``levels[0]`` are the points, each next level the maxima of FAN entries of the one below,
    with their least and greatest size. Points are packed by the two coordinates that vary most."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray):
        points = points.astype(np.int64)
        if len(sizes) > FAN:
            spread = points.var(axis=0)
            a, b = np.argsort(-spread, kind="stable")[:2]
            slab = np.empty(len(sizes), np.int64)
            slab[np.argsort(points[:, a], kind="stable")] = np.arange(len(sizes)) // max(FAN, int(np.sqrt(len(sizes) * FAN)))
            self.order = np.lexsort((points[:, b], slab))
        else:
            self.order = np.arange(len(sizes))
        self.levels = [(points[self.order], sizes[self.order], sizes[self.order])]
        while len(self.levels[-1][1]) > FAN:
            top, low, high = self.levels[-1]
            at = np.arange(0, len(low), FAN)
            self.levels.append((np.maximum.reduceat(top, at), np.minimum.reduceat(low, at), np.maximum.reduceat(high, at)))


def open_pairs(x, y, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Which pairs of entries of two levels may hold a link."""
    (px, lx, hx), (py, ly, hy) = x, y
    ok = (DEN * hx[a] >= NUM * ly[b]) & (DEN * hy[b] >= NUM * lx[a])
    step = max(1, (1 << 21) // max(1, px.shape[1]))
    at = np.flatnonzero(ok)
    for i in range(0, len(at), step):
        k = at[i : i + step]
        ok[k] = reachable(np.minimum(px[a[k]], py[b[k]]).sum(axis=1), lx[a[k]], ly[b[k]])
    return ok


def tree_join(x: Tree, y: Tree) -> tuple[np.ndarray, np.ndarray]:
    """Positions (in the given order of points) of pairs whose summed coordinate minima allow a link."""
    i, j = len(x.levels) - 1, len(y.levels) - 1
    nx, ny = len(x.levels[i][1]), len(y.levels[j][1])
    a, b = np.repeat(np.arange(nx), ny), np.tile(np.arange(ny), nx)
    while True:
        ok = open_pairs(x.levels[i], y.levels[j], a, b)
        a, b = a[ok], b[ok]
        if not i and not j:
            return x.order[a], y.order[b]
        if i >= j:
            i, (a, b) = i - 1, children(a, b, len(x.levels[i - 1][1]))
        else:
            j, (b, a) = j - 1, children(b, a, len(y.levels[j - 1][1]))


def children(parent: np.ndarray, other: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The entries below ``parent``, of n in their level, each beside its parent's partner."""
    below = (parent[:, None] * FAN + np.arange(FAN)).ravel()
    partner = np.repeat(other, FAN)
    return below[below < n], partner[below < n]


def size_class(n):
    return F.floor(F.log(n.cast("double")) / float(np.log(CLASS_STEP))).cast("int")


def tiles_of(n, members):
    """Tiles for so many members with sets of about n shingles."""
    return F.greatest(F.lit(1), F.ceil(members / F.least(F.lit(TILE), F.greatest(F.lit(16), F.lit(TILE_BYTES / 8) / n))).cast("int"))


def family_tiles(labelled: DataFrame) -> DataFrame:
    """(family, class, part, tile, mine, id, n, comp) of tokens whose members have several components.

    A family is a component, with the members of all tokens in which it is the most frequent one. ``mine`` rows are
    compared with the others of the same tile: the members outside the family's component, which stand in their own size
    class and in both neighbouring ones, with all members of a class. Either side is dealt by hash.
    """
    counts = labelled.groupBy("token", "comp").agg(F.count(F.lit(1)).alias("c"))
    mains = counts.groupBy("token").agg(F.max_by("comp", F.struct("c", "comp")).alias("family"), F.count(F.lit(1)).alias("kinds")).where("kinds > 1").select("token", "family")
    members = materialise(labelled.join(mains, "token").groupBy("family", "id").agg(F.first("n").alias("n"), F.first("comp").alias("comp")).withColumn("class", size_class(F.col("n"))), "members")
    outside = members.where("comp <> family").withColumn("class", F.explode(F.array([F.col("class") + d for d in (-1, 0, 1)])))
    width = F.pow(F.lit(CLASS_STEP), F.col("class") + 1)
    sizes = members.groupBy("family", "class").agg(F.count(F.lit(1)).alias("all")).join(outside.groupBy("family", "class").agg(F.count(F.lit(1)).alias("out")), ["family", "class"])
    sizes = materialise(sizes.select("family", "class", tiles_of(width, F.col("all")).alias("tiles"), tiles_of(width, F.col("out")).alias("parts")), "tiles")
    every = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    ours = outside.join(sizes, ["family", "class"]).select("family", "class", F.pmod(F.xxhash64("id"), "parts").cast("int").alias("part"), every(F.col("tiles")).alias("tile"), F.lit(True).alias("mine"), "id", "n", "comp")
    theirs = members.join(sizes, ["family", "class"]).select("family", "class", every(F.col("parts")).alias("part"), F.pmod(F.xxhash64("id", F.lit(1)), "tiles").cast("int").alias("tile"), F.lit(False).alias("mine"), "id", "n", "comp")
    return ours.unionByName(theirs)


KEY = ["family", "class", "part", "tile"]
KEY_TYPES = "family long, class int, part int, tile int"


def by_tile(rows: DataFrame, fn, schema: str) -> DataFrame:
    """``fn`` over the rows of each tile: a sort brings a tile's rows together, and a task holds one tile at a time."""
    names = rows.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(k).to_numpy() for k in KEY])
            cuts = [0, *(np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1).tolist(), batch.num_rows]
            for at, end in itertools.pairwise(cuts):
                key = tuple(keys[:, at].tolist())
                if held and key != last:
                    yield from fn(pa.Table.from_batches(held))
                    held = []
                held.append(batch.slice(at, end - at))
                last = key
        if held:
            yield from fn(pa.Table.from_batches(held))

    return rows.repartition(*KEY).sortWithinPartitions(*KEY).select(*names).mapInArrow(run, schema)


def sides(tile: pa.Table) -> tuple[np.ndarray, np.ndarray] | None:
    """Positions of the two sides of a tile, if it can give a link."""
    mine = tile.column("mine").to_numpy()
    x, y = np.flatnonzero(mine), np.flatnonzero(~mine)
    return (x, y) if len(x) and len(y) else None


def with_partner(tile: pa.Table) -> Iterator[pa.RecordBatch]:
    """The rows of a tile that have a possible partner of another component, by the trees."""
    if (both := sides(tile)) is None:
        return
    x, y = both
    comp, n = tile.column("comp").to_numpy(), tile.column("n").to_numpy()
    points = folded(tile.column("point").to_pylist())
    a, b = tree_join(Tree(points[x], n[x]), Tree(points[y], n[y]))
    a, b = x[a], y[b]
    other = comp[a] != comp[b]
    found = np.unique(np.concatenate([a[other], b[other]]))
    if len(found):
        yield from tile.select([*KEY, "mine", "id", "comp"]).take(pa.array(found)).to_batches()


def joining_links(tile: pa.Table) -> Iterator[pa.RecordBatch]:
    """(a, b): links of a tile that join components not joined before."""
    if (both := sides(tile)) is None:
        return
    x, y = both
    ids = tile.column("id").to_numpy()
    sets = [np.frombuffer(s, np.uint64) for s in tile.column("shingles").to_pylist()]
    n = np.fromiter(map(len, sets), np.int64, len(sets))
    root, comp = np.unique(tile.column("comp").to_numpy(), return_inverse=True)
    parent = list(range(len(root)))

    def find(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    # Shingles of this tile by number: the overlap of one set with all others is a count of marks.
    values, codes = np.unique(np.concatenate([sets[i] for i in y]), return_inverse=True)
    starts = np.cumsum(n[y]) - n[y]
    mark = np.zeros(len(values) + 1, np.int32)
    out: list[tuple[int, int]] = []
    for i in x.tolist():
        at = np.minimum(np.searchsorted(values, sets[i]), len(values) - 1)
        at = at[values[at] == sets[i]]
        mark[at] = 1
        overlap = np.add.reduceat(mark[codes], starts)
        mark[at] = 0
        for j in np.flatnonzero(links(overlap, n[i], n[y])).tolist():
            a, b = find(comp[i]), find(comp[y[j]])
            if a != b:
                parent[max(a, b)] = min(a, b)
                out.append((ids[i], ids[y[j]]))
    if out:
        a, b = (np.array(c, np.int64) for c in zip(*out, strict=True))
        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])


def classes_of(texts: DataFrame) -> DataFrame:
    """(id, n, rep) of (id, n, digest): rep is the least id of an equal set, null where the set has no copies.

    Classes with very many members are few (a bound on rows follows from the bound on members) and broadcast.
    """
    live = texts.where("n > 0")
    copies = materialise(live.where("id is not null").groupBy("digest").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies")).where("copies > 1"), "copies")
    hot = max(64, texts.count() // 4096)
    often, few = copies.where(F.col("copies") >= hot).select("digest", "rep"), copies.where(F.col("copies") < hot).select("digest", "rep")
    fast = live.join(F.broadcast(often), "digest").select("id", "n", "rep")
    rest = live.join(F.broadcast(often.select("digest")), "digest", "left_anti").join(few, "digest", "left").select("id", "n", "rep")
    return fast.unionByName(rest).unionByName(texts.where("n = 0").select("id", "n", F.lit(None).cast("long").alias("rep")))


def distinct_components(docs: DataFrame, profiled: DataFrame) -> DataFrame:
    """``link_components`` of documents whose ids differ."""
    classes = materialise(classes_of(profiled.where("is_doc").select("id", "n", "digest")), "classes")
    prefixed = materialise(prefixes(docs, common_shingles(profiled)), "prefixes")
    copied = classes.where("rep <> id").select("id")
    single = prefixed.where("n > 0 and id is not null").join(copied.hint("shuffle_hash"), "id", "left_anti")
    blocks = materialise(shared_blocks(single), "blocks")

    # Each set with the leader of most of its tokens.
    pairs = materialise(leader_pairs(blocks), "pairs")
    sets = materialise(shingle_sets(docs, pairs.select(F.col("a").alias("id")).union(pairs.select("b")).distinct()), "sets")
    first = materialise(verify(pairs, sets), "links")
    discard(sets)
    discard(pairs)

    # Families of tokens with several components.
    known = components(first)
    labelled = materialise(blocks.select("token", "id", "n").join(known.select(F.col("node").alias("id"), F.col("component").alias("comp")), "id", "left").select("token", "id", "n", F.coalesce("comp", "id").alias("comp")), "labelled")
    discard(blocks)
    tiles = materialise(family_tiles(labelled), "family")
    discard(labelled)
    possible = materialise(by_tile(tiles.join(prefixed.select("id", "point"), "id").select(*KEY, "mine", "id", "n", "comp", "point"), with_partner, f"{KEY_TYPES}, mine boolean, id long, comp long"), "possible")
    discard(tiles)
    discard(prefixed)
    sets = materialise(shingle_sets(docs, possible.select("id").distinct()), "sets")
    second = materialise(by_tile(possible.join(sets, "id").select(*KEY, "mine", "id", "comp", "shingles"), joining_links, "a long, b long"), "links")
    discard(sets)
    discard(possible)
    final = components(first.unionByName(second))
    named = classes.select("id", "n", F.coalesce("rep", "id").alias("class_id"))
    return named.join(final.select(F.col("node").alias("class_id"), "component"), "class_id", "left").select(
        F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), "class_id", F.coalesce("component", "class_id").alias("component_id"))


def link_components(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, n_shingles, class_id, component_id."""
    profiled = materialise(profile(docs), "profile")
    ids = profiled.where("is_doc and id is not null").select("id")
    if ids.groupBy("id").count().where("count > 1").isEmpty():
        return distinct_components(docs, profiled)
    # Rows that repeat a doc_id are numbered, linked by their numbers, and joined to one document afterwards.
    rows = materialise(docs.select(F.col("doc_id").cast("long").alias("real"), "text", F.monotonically_increasing_id().alias("doc_id")), "numbered")
    known = rows.where("real is not null")
    linked = materialise(distinct_components(known, profile(known)).join(known.select("doc_id", "real"), "doc_id"), "numbered-links")
    least = linked.groupBy(F.col("component_id").alias("c")).agg(F.min("real").alias("least"))
    merged = components(linked.join(least, F.col("component_id") == F.col("c")).select(F.col("real").alias("a"), F.col("least").alias("b")))
    found = linked.join(merged.select(F.col("node").alias("real"), "component"), "real", "left")
    classes = linked.groupBy(F.col("class_id").alias("k")).agg(F.min("real").alias("least_of_class"))
    found = found.join(classes, F.col("class_id") == F.col("k")).select(F.col("real").alias("doc_id"), "n_shingles", F.col("least_of_class").alias("class_id"), F.coalesce("component", "real").alias("component_id"))
    unnamed = profile(rows.where("real is null")).where("is_doc").select(F.lit(None).cast("long").alias("doc_id"), F.col("n").alias("n_shingles"), F.lit(None).cast("long").alias("class_id"), F.lit(None).cast("long").alias("component_id"))
    return found.unionByName(unnamed)


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose doc_id is the least of its component, with all their columns."""
    gone = link_components(docs).where("doc_id <> component_id").select("doc_id").distinct()
    return docs.join(gone.hint("shuffle_hash"), "doc_id", "left_anti").select(*docs.columns)
