"""Triangles and cliques of undirected edges, for all groups of partitions in one job.

Frames carry ``grp``: the group of partitions whose edges are enabled among themselves.  Edges
are oriented from lower to higher (degree, label), which keeps forward neighbourhoods small on
skewed graphs.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import cut, div

#: Triangles of a root from which on its cliques are dealt out by their second member.
HUB_TRIANGLES = 200_000
#: Triangles and neighbours of a root up to which it shares Arrow batches with others; a call of Python for each small root costs far more than its cliques.
SMALL_TRIANGLES = 50_000
#: Vertices with triangles at a root up to which sets of them are bits of whole numbers.
MASK_VERTICES = 2048
#: Rows of one task that lists triangles or searches roots: few bytes, much work, so tasks are not merged by their bytes.
ROWS_PER_TASK = 1_000_000
#: Ranges of labels from which blocks are made, pairs between two blocks, and tiles a pair may be sent to on average for the sake of that bound.
RANGES, CELL_PAIRS, MOST_TILES = 256, 500_000, 32
#: Marks and wedges looked at together.
MARKS, WEDGES = 1 << 24, 1 << 20


def undirected(edges: DataFrame, direction: str = "either") -> DataFrame:
    """(grp, u, v), u < v: pairs joined in either direction, or only those joined in both."""
    grp = F.col("grp") if "grp" in edges.columns else F.lit(0).alias("grp")
    pairs = edges.where("src <> dst").select(grp, F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("v"), (F.col("src") < F.col("dst")).alias("up"))
    if direction == "both":
        kept = pairs.groupBy("grp", "u", "v").agg(F.max("up").alias("a"), F.min("up").alias("b")).where("a and not b")
        return kept.select("grp", "u", "v")
    return pairs.select("grp", "u", "v").distinct()


def oriented(pairs: DataFrame) -> DataFrame:
    """(grp, a, b) with (degree, label) of a below that of b, and ``key`` = b's place in that order."""
    ends = pairs.select("grp", F.explode(F.array("u", "v")).alias("x")).groupBy("grp", "x").agg(F.count("*").alias("d"))
    du = ends.select("grp", F.col("x").alias("u"), F.col("d").alias("du"))
    dv = ends.select("grp", F.col("x").alias("v"), F.col("d").alias("dv"))
    both = pairs.join(du, ["grp", "u"]).join(dv, ["grp", "v"])
    first = F.struct("du", "u") < F.struct("dv", "v")
    return both.select("grp", F.when(first, F.col("u")).otherwise(F.col("v")).alias("a"), F.when(first, F.col("v")).otherwise(F.col("u")).alias("b"))


def triangles(pairs: DataFrame) -> DataFrame:
    """(grp, x, y, z) of each triangle, x < y < z; wedges open at the lowest corner."""
    out = oriented(pairs)
    one = out.select("grp", "a", F.col("b").alias("p"))
    two = out.select("grp", "a", F.col("b").alias("q"))
    wedges = one.join(two, ["grp", "a"]).where("p < q")
    closed = wedges.join(pairs.select("grp", F.col("u").alias("p"), F.col("v").alias("q")), ["grp", "p", "q"])
    corners = F.array_sort(F.array("a", "p", "q"))
    return closed.select("grp", corners[0].alias("x"), corners[1].alias("y"), corners[2].alias("z"))


def _tiles(cells: dict[tuple[int, int], int]) -> tuple[int, list[tuple[int, int, int]]]:
    """(ranges in a block, tiles) of a group with so many pairs between ranges (i, j), i <= j.

    A tile i <= j <= k holds the pairs between its blocks; only those are listed whose blocks are all joined.  Blocks are
    halved until no two share more than CELL_PAIRS pairs, unless that sends a pair to more than MOST_TILES tiles.
    """
    total, chosen, width = sum(cells.values()), None, RANGES
    while width:
        joined: dict[tuple[int, int], int] = {}
        for (i, j), n in cells.items():
            at = i // width, j // width
            joined[at] = joined.get(at, 0) + n
        ahead: dict[int, list[int]] = {}
        for i, j in sorted(joined):
            ahead.setdefault(i, []).append(j)
        tiles, sent = [], 0
        for i, js in ahead.items():
            for j in js:
                for k in js:
                    if k >= j and (j, k) in joined:
                        tiles.append((i, j, k))
                        sent += sum(joined[c] for c in {(i, j), (i, k), (j, k)})
            if chosen and sent > MOST_TILES * total:
                return chosen
        chosen = width, tiles
        if max(joined.values()) <= CELL_PAIRS:
            break
        width //= 2
    return chosen


def _probe(lists: tuple, marks: tuple, owner: np.ndarray, row: np.ndarray):
    """Chunks (n, z): z is in the list of owner[n] and in that of row[n].  lists and marks are (begins, values), values below 2**32."""
    (begins, values), (m_begins, m_values) = lists, marks
    top = int(max(values.max(initial=-1), m_values.max(initial=-1))) + 1
    order = np.argsort(row, kind="stable")
    many = (begins[owner + 1] - begins[owner])[order]
    order, many = order[many > 0], many[many > 0]
    if not top or not len(order):
        return
    place_of, work = row[order], np.cumsum(many)
    rows_at_once = min(max(1, MARKS // top), len(m_begins))
    table = np.zeros(rows_at_once * top, np.bool_)
    at = 0
    while at < len(order):
        first = int(place_of[at])
        end = min(np.searchsorted(work, work[at] - many[at] + WEDGES, "right"), np.searchsorted(place_of, first + rows_at_once, "left"))
        end = max(at + 1, int(end))
        some, sizes, last = order[at:end], many[at:end], int(place_of[end - 1])
        of = np.repeat(np.arange(last + 1 - first), np.diff(m_begins[first : last + 2]))
        marked = of * top + m_values[m_begins[first] : m_begins[last + 1]]
        table[marked] = True
        ends = np.cumsum(sizes)
        place = np.arange(ends[-1]) + np.repeat(begins[owner[some]] - (ends - sizes), sizes)
        z = values[place]
        hit = table[np.repeat((place_of[at:end] - first) * top, sizes) + z]
        yield np.repeat(some, sizes)[hit], z[hit]
        table[marked] = False
        at = end


def _closed(u: np.ndarray, v: np.ndarray, role: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Triangles x < y < z of a tile's pairs u < v; the bits of role tell which pairs may be xy (1), xz (2) and yz (4).

    For each pair xy the shorter of the lists of x and y is looked up in the other.
    """
    names, ids = np.unique(np.concatenate([u, v]), return_inverse=True)
    order = np.argsort(ids[: len(u)] * len(names) + ids[len(u) :])
    u, v, role = ids[: len(u)][order], ids[len(u) :][order], role[order]

    def lists(bit):
        chosen = role & bit > 0
        return np.concatenate([[0], np.cumsum(np.bincount(u[chosen], minlength=len(names)))]), v[chosen]

    xz, yz = lists(2), lists(4)
    x, y = u[role & 1 > 0], v[role & 1 > 0]
    of_x, of_y = np.diff(xz[0])[x], np.diff(yz[0])[y]
    out = []
    for some, own, other, a, b in ((of_y <= of_x, yz, xz, y, x), (of_y > of_x, xz, yz, x, y)):
        some = np.flatnonzero(some & (of_x > 0) & (of_y > 0))
        out += [(x[some[n]], y[some[n]], z) for n, z in _probe(own, other, a[some], b[some])]
    return tuple(names[np.concatenate([np.empty(0, np.int64), *[o[c] for o in out]])] for c in range(3))


def _by_key(batches, width: int):
    """Columns of the rows of one key each; rows come in order of their first ``width`` columns.

    Yields whole tables of several keys: rows of a key that a batch ends with wait for the next.
    """
    held = None
    for batch in batches:
        columns = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        if not len(columns[0]):
            continue
        if held:
            same = all(h[0][0] == c[0] == c[-1] for h, c in zip(held[:width], columns[:width], strict=True))
            if same:  # still the same key throughout
                for h, c in zip(held, columns, strict=True):
                    h.append(c)
                continue
            columns = [np.concatenate([*h, c]) for h, c in zip(held, columns, strict=True)]
        last = np.ones(len(columns[0]), bool)
        for c in columns[:width]:
            last &= c == c[-1]
        begin = int(np.argmax(last))
        if begin:
            yield [c[:begin] for c in columns]
        held = [[c[begin:]] for c in columns]
    if held:
        yield [np.concatenate(h) for h in held]


def _bounds(keys: list[np.ndarray]) -> np.ndarray:
    """First rows of each key, and the number of rows."""
    change = reduce(np.logical_or, [k[1:] != k[:-1] for k in keys])
    return np.concatenate([[0], np.flatnonzero(change) + 1, [len(keys[0])]])


def _listed(batches):
    """Triangles (grp, x, y, z) of rows (tile, grp, u, v, role) in order of tile."""
    for tile, grp, u, v, role in _by_key(batches, 1):
        begins = _bounds([tile])
        for lo, hi in zip(begins[:-1], begins[1:], strict=True):
            corners = _closed(u[lo:hi], v[lo:hi], role[lo:hi])
            for at in range(0, len(corners[0]), WEDGES):
                some = [c[at : at + WEDGES] for c in corners]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some[0]), grp[lo], np.int32)), *[pa.array(c, pa.int64()) for c in some]], ["grp", "x", "y", "z"])


def tiled_triangles(pairs: DataFrame) -> DataFrame:
    """The rows of triangles() without a row for each wedge: blocks of labels in a grid of tiles, lists intersected in a tile.

    The driver holds pair counts between at most RANGES ranges of labels.  ``pairs`` is read twice.
    """
    spark = pairs.sparkSession
    ends = pairs.agg(F.min("u"), F.max("v")).first()
    least, size = (ends[0], (ends[1] - ends[0]) // RANGES + 1) if ends[0] is not None else (0, 1)
    ranged = pairs.select("grp", "u", "v", div(F.col("u") - least, size).cast("int").alias("i"), div(F.col("v") - least, size).cast("int").alias("j"))
    cells: dict[int, dict[tuple[int, int], int]] = {}
    for r in ranged.groupBy("grp", "i", "j").agg(F.count("*").alias("n")).collect():
        cells.setdefault(r.grp, {})[r.i, r.j] = r.n
    widths, sent, rows = [], [], 0
    for grp, own in sorted(cells.items()):
        width, tiles = _tiles(own)
        widths.append((grp, width))
        joined: dict[tuple[int, int], int] = {}
        for (i, j), n in own.items():
            joined[i // width, j // width] = joined.get((i // width, j // width), 0) + n
        for number, (i, j, k) in enumerate(tiles, len(sent)):
            held = sorted({(i, j), (i, k), (j, k)})
            sent.append([(number, grp, *c, (c == (i, j)) + 2 * (c == (i, k)) + 4 * (c == (j, k))) for c in held])
            rows += sum(joined[c] for c in held)
    blocks = F.broadcast(spark.createDataFrame(widths, "grp int, width int"))
    table = F.broadcast(spark.createDataFrame([r for own in sent for r in own], "tile int, grp int, i int, j int, role int"))
    tasks = max(spark.sparkContext.defaultParallelism, min(len(sent), -(-rows // ROWS_PER_TASK)))
    block = lambda c: div(F.col(c), F.col("width")).cast("int").alias(c)
    dealt = ranged.join(blocks, "grp").select("grp", "u", "v", block("i"), block("j")).join(table, ["grp", "i", "j"]).select("tile", "grp", "u", "v", "role")
    return dealt.repartition(tasks, "tile").sortWithinPartitions("tile").mapInArrow(_listed, "grp int, x long, y long, z long")


def triangle_counts(pairs: DataFrame) -> DataFrame:
    """(grp, label, triangles) of vertices with at least one."""
    return triangles(pairs).select("grp", F.explode(F.array("x", "y", "z")).alias("label")).groupBy("grp", "label").agg(F.count("*").alias("triangles"))


def cliques(pairs: DataFrame, k: int) -> DataFrame:
    """(grp, members) of all cliques of k vertices: prefixes grow by joins with forward neighbours.

    A prefix goes as soon as its common forward neighbours cannot fill it up to k.
    """
    ahead = oriented(pairs).groupBy("grp", "a").agg(F.collect_list("b").alias("ahead"))
    now = ahead.where(F.size("ahead") >= k - 1).select("grp", F.array("a").alias("members"), F.col("ahead").alias("open"))
    for size in range(2, k + 1):
        grown = now.select("grp", "members", "open", F.explode("open").alias("x"))
        grown = grown.join(ahead.withColumnRenamed("a", "x"), ["grp", "x"], "left")
        rest = F.array_intersect("open", F.coalesce("ahead", F.array().cast("array<long>")))
        now = grown.select("grp", F.concat("members", F.array("x")).alias("members"), rest.alias("open")).where(F.size("open") >= k - size)
    return now.select("grp", F.array_sort("members").alias("members"))


def _enumerate(first: tuple[int, ...], near: dict[int, set[int]], open_: set[int], closed: set[int]):
    """Maximal cliques that begin with ``first`` and go on in open_, by pivoting on the vertex with most open neighbours."""
    stack = [(first, open_, closed)]
    while stack:
        have, open_, closed = stack.pop()
        if not open_ and not closed:
            yield sorted(have)
            continue
        pivot = max(open_ | closed, key=lambda x: len(open_ & near[x]))
        for x in sorted(open_ - near[pivot]):
            stack.append(((*have, x), open_ & near[x], closed & near[x]))
            open_ = open_ - {x}
            closed = closed | {x}


def _from_root(root: int, second: int | None, xs: list, ys: list, max_size: int | None) -> list[list[int]]:
    """Maximal cliques in which ``root`` (and ``second``) come first, from the edges (x, y) among their neighbours; y is null for a neighbour alone."""
    near: dict[int, set[int]] = {}
    for x, y in zip(xs, ys, strict=True):
        near.setdefault(x, set())
        if y is not None:
            near[x].add(y)
            near.setdefault(y, set()).add(x)
    first, least = ((root,), root) if second is None else ((root, second), second)  # with second, the vertices here neighbour both
    later = {x for x in near if x > least}
    found = list(_enumerate(first, near, later, set(near) - later))
    return [m[:max_size] for m in found] if max_size else found


def _rooted(max_size: int | None):
    def run(key, table):
        found = _from_root(key[1].as_py(), key[2].as_py(), table.column("x").to_pylist(), table.column("y").to_pylist(), max_size)
        return pa.table({"grp": pa.array([key[0].as_py()] * len(found), pa.int32()), "members": pa.array(found, pa.list_(pa.int64()))})

    return run


def _grow(near: list[int], open_: int, closed: int):
    """Maximal cliques of open vertices, as bits, that no closed one enlarges; pivots like _enumerate."""
    stack = [(0, open_, closed)]
    while stack:
        have, open_, closed = stack.pop()
        if not open_:
            if not closed:
                yield have
            continue
        if not open_ & (open_ - 1):  # one vertex
            if not closed & near[open_.bit_length() - 1]:
                yield have | open_
            continue
        rest, left = closed, open_
        while rest and left:
            low = rest & -rest
            rest ^= low
            missed = open_ & ~near[low.bit_length() - 1]
            if missed.bit_count() < left.bit_count():
                left = missed
        rest = open_
        while rest and left & (left - 1):
            low = rest & -rest
            rest ^= low
            missed = open_ & ~near[low.bit_length() - 1]
            if missed.bit_count() < left.bit_count():
                left = missed
        while left:
            low = left & -left
            left ^= low
            n = near[low.bit_length() - 1]
            stack.append((have | low, open_ & n, closed & n))
            open_ ^= low
            closed |= low


def _batched(max_size: int | None):
    """Maximal cliques (grp, members) in which the root comes first, of rows (grp, root, x, y) in order of grp and root; y is -1 for a neighbour alone."""

    def run(batches):
        for grp, root, xs, ys in _by_key(batches, 2):
            begins = _bounds([grp, root])
            own = np.repeat(np.arange(len(begins) - 1), np.diff(begins))
            linked = ys >= 0
            # Vertices of each root that have an edge, in order of label; their places among these are the bits.
            of, ends = np.concatenate([own[linked]] * 2), np.concatenate([xs[linked], ys[linked]])
            order = np.lexsort((ends, of))
            fresh = np.ones(len(order), bool)
            fresh[1:] = (of[order][1:] != of[order][:-1]) | (ends[order][1:] != ends[order][:-1])
            place = np.empty(len(order), np.int64)
            place[order] = np.cumsum(fresh) - 1
            holder, names = of[order][fresh], ends[order][fresh]
            starts = np.searchsorted(holder, np.arange(len(begins)))
            place -= starts[of]
            half = len(place) // 2
            first = np.searchsorted(np.flatnonzero(names > root[begins[holder]]), starts) if len(names) else starts  # later vertices before each root's
            later = np.diff(first)
            row_at = np.concatenate([[0], np.cumsum(linked)])[begins]
            # A neighbour without an edge is a clique of two.
            alone_root, alone = own[~linked], xs[~linked]
            key = np.searchsorted(np.unique(ends), alone) if len(ends) else alone
            if len(ends):
                every = np.unique(ends)
                known = every[np.minimum(key, len(every) - 1)] == alone
                codes = holder * len(every) + np.searchsorted(every, names)
                wanted = alone_root * len(every) + np.minimum(key, len(every) - 1)
                at = np.minimum(np.searchsorted(codes, wanted), len(codes) - 1)
                single = ~(known & (codes[at] == wanted))
            else:
                single = np.ones(len(alone), bool)
            out_root, sizes, flat = alone_root[single].tolist(), [2] * int(single.sum()), np.stack([root[begins[alone_root[single]]], alone[single]], 1).ravel().tolist()
            a, b, roots, labels = place[:half].tolist(), place[half:].tolist(), root[begins[:-1]].tolist(), names.tolist()
            for n, lo, hi, begin, end, more in zip(range(len(roots)), row_at[:-1].tolist(), row_at[1:].tolist(), starts[:-1].tolist(), starts[1:].tolist(), later.tolist(), strict=True):
                count, r = end - begin, roots[n]
                if count > MASK_VERTICES:
                    rows = slice(int(begins[n]), int(begins[n + 1]))
                    edged = linked[rows]
                    for members in _from_root(r, None, xs[rows][edged].tolist(), ys[rows][edged].tolist(), None):
                        out_root.append(n)
                        sizes.append(len(members))
                        flat += members
                    continue
                near = [0] * count
                for p, q in zip(a[lo:hi], b[lo:hi], strict=True):
                    near[p] |= 1 << q
                    near[q] |= 1 << p
                for s in range(count - more, count):
                    open_ = near[s] >> (s + 1) << (s + 1)
                    closed = near[s] & ((1 << s) - 1)
                    if not open_:
                        if not closed:
                            out_root.append(n)
                            sizes.append(2)
                            flat += (r, labels[begin + s])
                        continue
                    for have in _grow(near, open_, closed):
                        out_root.append(n)
                        sizes.append(2 + have.bit_count())
                        flat += (r, labels[begin + s])
                        while have:
                            low = have & -have
                            have ^= low
                            flat.append(labels[begin + low.bit_length() - 1])
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), pa.array(flat, pa.int64()))
            if max_size:
                lists = pa.array([m[:max_size] for m in lists.to_pylist()], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([pa.array(grp[begins[np.array(out_root, np.int64)]], pa.int32()), lists], ["grp", "members"])

    return run


def maximal_cliques(pairs: DataFrame, max_size: int | None = None, roots=None, hub: int = HUB_TRIANGLES, small: int = SMALL_TRIANGLES) -> DataFrame:
    """(grp, members) of all maximal cliques of two or more vertices.

    Each vertex gets the edges among its neighbours (its triangles), except those between two of lesser label, and
    enumerates the cliques in which it is the least label; ``roots``, a condition on that ``root``, picks some of them.
    A root in more than ``hub`` triangles is divided by the second least member: a task then holds the common
    neighbours of two vertices.  A root with no more than ``small`` triangles and neighbours shares a batch with
    others.  ``max_size`` truncates members, it does not list subsets.
    """
    # Both are read several times below.
    pairs = cut(pairs.withColumn("grp", F.col("grp").cast("int")))
    t = cut(tiled_triangles(pairs))
    none = F.lit(None).cast("long")
    corners = F.array(F.struct(F.col("x").alias("root"), F.col("y").alias("x"), F.col("z").alias("y")), F.struct(F.col("y").alias("root"), F.col("x").alias("x"), F.col("z").alias("y")))
    sides = t.select("grp", F.explode(corners).alias("of")).select("grp", "of.*")
    flip = pairs.select("grp", F.col("u").alias("root"), F.col("v").alias("x"))
    if roots is not None:
        sides, flip = sides.where(roots), flip.where(roots)
    every = sides.union(flip.withColumn("y", none))
    # With d neighbours a root has at most d * (d - 1) / 2 triangles, so few are counted.
    degree = pairs.select("grp", F.explode(F.array("u", "v")).alias("root")).groupBy("grp", "root").agg(F.count("*").alias("d")).where((F.col("d") * (F.col("d") + 1) / 2 > min(hub, small)))
    if roots is not None:
        degree = degree.where(roots)
    wide = cut(degree.select("grp", "root"))
    counted, few = None, every
    if not wide.isEmpty():
        counted = cut(every.join(wide, ["grp", "root"], "left_semi").groupBy("grp", "root").agg(F.count("y").alias("n"), F.count("*").alias("m")).where((F.col("n") > hub) | (F.col("m") > small)))
        few = every.join(counted.select("grp", "root"), ["grp", "root"], "left_anti")
    tasks = max(pairs.sparkSession.sparkContext.defaultParallelism, -(-(2 * t.count() + pairs.count()) // ROWS_PER_TASK))
    few = few.select("grp", "root", "x", F.coalesce("y", F.lit(-1).cast("long")).alias("y"))
    # Dealt by a hash of the key, not the key: Spark drops a shuffle by the join's own keys and may then turn the join into one that does not keep them together.
    few = few.repartition(tasks, F.xxhash64("grp", "root")).sortWithinPartitions("grp", "root")
    found = few.mapInArrow(_batched(max_size), "grp int, members array<long>")
    if counted is None or counted.isEmpty():
        return found
    large = counted.where(F.col("n") > hub).select("grp", "root")
    groups = every.join(counted.where(F.col("n") <= hub).select("grp", "root"), ["grp", "root"], "left_semi").select("grp", "root", none.alias("second"), "x", "y")
    if not large.isEmpty():
        # For root r and second s > r: vertices x with triangle rsx, and the edges among them, which close a triangle with r.
        of = sides.join(large, ["grp", "root"])
        links = of.select("grp", "root", F.col("x").alias("second"), F.col("y").alias("x")).union(of.select("grp", "root", F.col("y").alias("second"), "x")).where("second > root")
        among = of.select("grp", "root", "x", "y")
        joined = links.join(among, ["grp", "root", "x"]).join(links.select("grp", "root", "second", F.col("x").alias("y")), ["grp", "root", "second", "y"])
        # Pairs of the root without a common neighbour are maximal as they stand: a group with no vertex but the pair.
        alone = flip.join(large, ["grp", "root"]).where("x > root").select("grp", "root", F.col("x").alias("second"))
        alone = alone.join(links.select("grp", "root", "second"), ["grp", "root", "second"], "left_anti")
        pairs_only = alone.select("grp", F.array("root", "second").alias("members"))
        rows = links.select("grp", "root", "second", "x", none.alias("y")).union(joined.select("grp", "root", "second", "x", "y"))
        groups = groups.union(rows)
        found = found.union(pairs_only)
    return found.union(groups.groupBy("grp", "root", "second").applyInArrow(_rooted(max_size), "grp int, members array<long>"))
