"""MinHash near-duplicates through a multi-index Hamming join.

A document's signature has ``SYMBOLS`` min-hash symbols of 16 bits.  It is split into chunks of
``CHUNK`` symbols; two signatures within ``2 * chunks - 1`` differing symbols agree, by the
pigeonhole principle, in some chunk up to one symbol.  Every chunk is therefore indexed once for
each position that may be wrong (the allowed error is enumerated), and all signature pairs within
that distance meet under a key.  At a Jaccard similarity of 0.8 the chance that a pair meets
under no key at all is 3e-6, and candidates from any key are confirmed on the full sets.

Skew: exact copies collapse to one representative first.  A key's members are linked to its
least and its greatest member (two links a row, whatever the size of the group); components of
these confirmed links leave few keys whose members are still apart, and only pairs across
components are compared further, in tiles of bounded size of which one side at least lies
outside the key's largest component.  Links of a hub and rows of a large component are dealt out
over salts.  No pair within the similarity is lost to a cap.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from .common import cut, few_or_shuffled, texts_of
from .shingles import batches, mix, shingle_sets

SYMBOLS, CHUNK = 72, 6
TILE = 1024
#: Ways in which the rows of one key or component are dealt out for a join.
SALTS = 16
#: A document with more links than this, and than one in 10,000 of all, has them dealt out.
HOT_LINKS = 1000
_RNG = np.random.default_rng(7_654_321)
_SLOPES = _RNG.integers(0, 2**32, SYMBOLS, dtype=np.uint64).astype(np.uint32) | np.uint32(1)
_PLACES = _RNG.integers(0, 2**63, SYMBOLS, dtype=np.uint64) | np.uint64(1)


def signatures(sets: list[np.ndarray]) -> np.ndarray:
    """One row of symbols for each set; all sets must have members."""
    high = (np.concatenate(sets) >> np.uint64(32)).astype(np.uint32)
    starts = np.cumsum([0, *map(len, sets[:-1])])
    out = np.empty((len(sets), SYMBOLS), np.uint16)
    for j, slope in enumerate(_SLOPES):
        least = np.minimum.reduceat(high * slope, starts)
        out[:, j] = (least * np.uint32(0x9E3779B1)) >> np.uint32(16)
    return out


def index_keys(sig: np.ndarray) -> np.ndarray:
    """Keys of each signature: every chunk with every single position left out."""
    terms = (sig.astype(np.uint64) + np.uint64(1)) * _PLACES
    keys = []
    for chunk in range(SYMBOLS // CHUNK):
        own = terms[:, chunk * CHUNK : (chunk + 1) * CHUNK]
        whole = own.sum(1)
        keys += [mix(whole - own[:, j] + np.uint64(chunk * CHUNK + j)) for j in range(CHUNK)]
    return np.stack(keys, 1).view(np.int64)


def most_distance(percent: int) -> int:
    """Signature distance beyond which a pair at the similarity is 4.5 standard deviations off."""
    miss = 1 - percent / 100
    return int(np.ceil(SYMBOLS * miss + 4.5 * np.sqrt(SYMBOLS * miss * (1 - miss))))


def _sketch(width: int):
    def run(batch_iter):
        for batch in batch_iter:
            texts, ids = texts_of(batch.column(1)), batch.column(0)
            for begin, end in batches(texts):
                sets = shingle_sets(texts[begin:end], width)
                full = [i for i, s in enumerate(sets) if len(s)]
                sigs = iter(signatures([sets[i] for i in full])) if full else iter(())
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.slice(begin, end - begin),
                        pa.array([len(s) for s in sets], pa.int64()),
                        pa.array(np.array([s.sum(dtype=np.uint64) for s in sets], np.uint64).view(np.int64)),
                        pa.array(np.array([np.bitwise_xor.reduce(mix(s)) for s in sets], np.uint64).view(np.int64)),
                        pa.array([next(sigs).tobytes() if len(s) else None for s in sets], pa.binary()),
                    ],
                    ["id", "n", "f1", "f2", "sig"],
                )

    return run


def _matrix(column) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint16).reshape(-1, SYMBOLS)


def _emit_keys(batch_iter):
    for batch in batch_iter:
        for at in range(0, batch.num_rows, 4096):
            part = batch.slice(at, 4096)
            keys = index_keys(_matrix(part.column(1)))
            ids = np.repeat(part.column(0).to_numpy(zero_copy_only=False), keys.shape[1])
            yield pa.RecordBatch.from_arrays([pa.array(keys.ravel()), pa.array(ids)], ["key", "rid"])


def _near_signatures(limit: int):
    def run(batch_iter):
        for batch in batch_iter:
            gap = (_matrix(batch.column(2)) != _matrix(batch.column(3))).sum(1)
            near = pa.array(gap <= limit)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(near), batch.column(1).filter(near)], ["x", "y"])

    return run


def _near_rows(rows, cols, n, comp, sig, limit: int, percent: int):
    """Index pairs of rows and cols in different components that sizes and signatures admit."""
    for at in range(0, len(rows), 64):
        own = rows[at : at + 64]
        fit = comp[own][:, None] != comp[cols]
        fit &= 100 * np.minimum(n[own][:, None], n[cols]) >= percent * np.maximum(n[own][:, None], n[cols])
        x, y = np.nonzero(fit)
        for lo in range(0, len(x), 1 << 16):
            u, v = own[x[lo : lo + (1 << 16)]], cols[y[lo : lo + (1 << 16)]]
            near = (sig[u] != sig[v]).sum(1) <= limit
            yield u[near], v[near]


def _cell_rows(key, table):
    """Rows and columns of a cell: two tiles of guests, or a tile of guests and one of hosts."""
    ids, n, comp, tile, guest = (table.column(c).to_numpy(zero_copy_only=False) for c in ("rid", "n", "comp", "tile", "guest"))
    if key[1].as_py():
        rows, cols = np.flatnonzero(guest), np.flatnonzero(~guest)
    else:
        rows, cols = np.flatnonzero(tile == key[2].as_py()), np.flatnonzero(tile == key[3].as_py())
    return ids, n, comp, rows, cols, _matrix(table.column("sig"))


def _tile_anchors(limit: int, percent: int):
    """Of a key's cell: members outside its largest component that are in a candidate pair."""

    def run(key, table):
        ids, n, comp, rows, cols, sig = _cell_rows(key, table)
        anchor = table.column("anchor")[0].as_py()
        close = np.zeros(len(ids), bool)
        for u, v in _near_rows(rows, cols, n, comp, sig, limit, percent):
            close[u] = close[v] = True
        found = np.unique(ids[close & (comp != anchor)])
        return pa.table({"anchor": pa.array(np.full(len(found), anchor), pa.int64()), "rid": pa.array(found, pa.int64())})

    return run


def _tile_links(limit: int, percent: int):
    """Of an anchor's cell: pairs across components whose full sets are similar enough."""

    def run(key, table):
        ids, n, comp, rows, cols, sig = _cell_rows(key, table)
        grams = table.column("grams").combine_chunks()
        ends = np.cumsum(grams.value_lengths().to_numpy())
        starts = ends - n
        words = np.unique(grams.flatten().to_numpy(), return_inverse=True)[1]
        held = np.zeros(int(words.max(initial=0)) + 1, bool)
        links = [np.empty((0, 2), np.int64)]
        for u, v in _near_rows(rows, cols, n, comp, sig, limit, percent):
            for own in np.unique(u):
                mates = v[u == own]
                held[words[starts[own] : ends[own]]] = True
                spans = np.concatenate([words[starts[m] : ends[m]] for m in mates])
                shared = np.add.reduceat(held[spans].astype(np.int64), np.cumsum([0, *n[mates[:-1]]]))
                held[words[starts[own] : ends[own]]] = False
                good = mates[100 * shared >= percent * (n[own] + n[mates] - shared)]
                links.append(np.stack([np.minimum(ids[own], ids[good]), np.maximum(ids[own], ids[good])], 1))
        found = np.unique(np.concatenate(links), axis=0)
        return pa.table({"a": pa.array(found[:, 0], pa.int64()), "b": pa.array(found[:, 1], pa.int64())})

    return run


def _cells(df: DataFrame, by: str, *keep: str):
    """Rows of each ``by`` in cells of two tiles of about TILE rows: guests with guests, guests with hosts.

    Hosts belong to one component and are never paired with one another, so a host comes once for
    each tile of guests, however large its component is.
    """
    tiles = lambda n: F.greatest(F.lit(1), F.ceil(F.col(n) / TILE)).cast("int")
    of = lambda n: F.sequence(F.lit(0), tiles(n) - 1)
    tiled = df.withColumn("tile", F.pmod(F.xxhash64("rid"), F.when(F.col("guest"), tiles("guests")).otherwise(tiles("hosts"))).cast("int"))
    cell = lambda mixed, left, right: F.struct(F.lit(mixed).alias("mixed"), left.alias("left"), right.alias("right"))
    among = F.transform(of("guests"), lambda m: cell(False, F.least("tile", m), F.greatest("tile", m)))
    beside = F.transform(of("hosts"), lambda h: cell(True, F.col("tile"), h))
    hosted = F.transform(of("guests"), lambda g: cell(True, g, F.col("tile")))
    tiled = tiled.withColumn("cell", F.explode(F.when(F.col("guest"), F.concat(among, beside)).otherwise(hosted)))
    return tiled.select(by, "cell.mixed", "cell.left", "cell.right", "tile", "guest", "rid", "n", "sig", "comp", *keep).groupBy(by, "mixed", "left", "right")


def _beside(rows: DataFrame, few: DataFrame, key: str, how: str = "inner") -> DataFrame:
    """rows joined with ``few``, which has one row for each key: a hot key's rows are dealt out over SALTS tasks."""
    spread = few.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("__salt", F.pmod(F.xxhash64("rid"), F.lit(SALTS)).cast("int")).join(spread, [key, "__salt"], how).drop("__salt")


def _pools(meets: DataFrame, known: DataFrame, sizes: DataFrame):
    """Cells of each anchor: the members of that component and the outsiders that came near it."""
    crowd = meets.groupBy("anchor").agg(F.count("*").alias("guests"))
    crowd = cut(crowd.join(sizes.select(F.col("comp").alias("anchor"), F.col("size").alias("hosts")), "anchor", "left").na.fill(1, ["hosts"]))
    keep = ["anchor", "guests", "hosts", "rid", "n", "sig", "comp", "grams", "guest"]
    hosts = _beside(known, crowd.withColumn("comp", F.col("anchor")), "comp").withColumn("guest", F.lit(False))
    guests = _beside(meets, crowd, "anchor").join(known, "rid").withColumn("guest", F.lit(True))
    return _cells(guests.select(keep).union(hosts.select(keep)), "anchor", "grams")


def _emit_sets(width: int):
    def run(batch_iter):
        for batch in batch_iter:
            texts, ids = texts_of(batch.column(1)), batch.column(0)
            for begin, end in batches(texts):
                sets = [s.view(np.int64) for s in shingle_sets(texts[begin:end], width)]
                offsets = np.cumsum([0, *map(len, sets)]).astype(np.int32)
                grams = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(sets)))
                yield pa.RecordBatch.from_arrays([ids.slice(begin, end - begin), grams], ["rid", "grams"])

    return run


def _links(stars: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Pairs (x, y) with y the end that has too many, and the salts of such ends: (node, salts).

    Fewer than one end in HOT_LINKS links is hot, and never more than 20,000 are.
    """
    most = max(HOT_LINKS, stars.count() // 10_000)
    ends = stars.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count("*").alias("links")).where(F.col("links") > most)
    hot = F.broadcast(cut(ends.select("node", F.ceil(F.col("links") / most).cast("int").alias("salts"))))  # at most 20,000 rows
    marked = stars.join(hot.select(F.col("node").alias("a"), F.lit(True).alias("hub")), "a", "left")
    return marked.select(F.when(F.col("hub"), F.col("b")).otherwise(F.col("a")).alias("x"), F.when(F.col("hub"), F.col("a")).otherwise(F.col("b")).alias("y")), hot


def _with_ends(pairs: DataFrame, hot: DataFrame, table: DataFrame, value: str) -> DataFrame:
    """pairs (x, y) with ``vx`` and ``vy``, the values of table (rid, value) at both ends.

    The value of x travels to y, so what a hub holds is sent once for each of its salts, not with each link.
    """
    salts = hot.select(F.col("node").alias("y"), "salts")
    left = table.select(F.col("rid").alias("x"), F.col(value).alias("vx"))
    right = table.select(F.col("rid").alias("y"), F.col(value).alias("vy")).join(salts, "y", "left")
    right = right.withColumn("salt", F.explode(F.sequence(F.lit(0), F.coalesce("salts", F.lit(1)) - 1))).drop("salts")
    salted = pairs.join(salts, "y", "left").withColumn("salt", F.pmod(F.xxhash64("x"), F.coalesce("salts", F.lit(1))).cast("int")).drop("salts")
    return salted.join(left, "x").join(right, ["y", "salt"]).select("x", "y", "vx", "vy")


def _close(pairs: DataFrame, hot: DataFrame, reps: DataFrame, limit: int) -> DataFrame:
    """Those pairs (x, y) whose signatures are within the distance."""
    return _with_ends(pairs, hot, reps, "sig").mapInArrow(_near_signatures(limit), "x long, y long")


def _confirm(pairs: DataFrame, hot: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those pairs, as (a, b), whose full sets are similar enough."""
    joined = _with_ends(pairs, hot, sets, "grams").withColumns({"nx": F.size("vx"), "ny": F.size("vy")})
    joined = joined.where((F.col("nx") > 0) & (100 * F.least("nx", "ny") >= percent * F.greatest("nx", "ny")))
    joined = joined.select("x", "y", (F.col("nx") + F.col("ny")).alias("both"), F.size(F.array_intersect("vx", "vy")).alias("shared"))
    joined = joined.where(F.col("shared") * 100 >= (F.col("both") - F.col("shared")) * percent)
    return joined.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def _labelled(reps: DataFrame, roots: DataFrame) -> DataFrame:
    """reps with ``comp``: the root of the node's component, else the node itself."""
    joined = reps.join(roots, reps.rid == roots.node, "left")
    return joined.select(*[reps[c] for c in reps.columns], F.coalesce("root", "rid").alias("comp"))


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row of docs (doc_id, text, ...).

    Documents are linked where 100 * |A and B| >= percent * |A or B| over their shingle sets;
    component_id is the least doc_id reachable and kept marks the row that bears it.  Null
    and empty texts have an empty set and are linked with nothing, and equal sets are linked
    whatever their size.  A null doc_id gives a row of its own: it is never a component_id,
    joins the component of an equal set, and is kept where there is none.  Repeated rows come
    back repeated; rows that share a doc_id are one document.  Other columns are ignored.
    """
    source = docs.select(F.col("doc_id").cast("long").alias("id"), "text")
    rows = cut(source.mapInArrow(_sketch(width), "id long, n long, f1 long, f2 long, sig binary"))
    same = ["n", "f1", "f2"]
    reps = cut(rows.where("n > 0 and id is not null").groupBy(same).agg(F.min("id").alias("rid"), F.max("sig").alias("sig")))

    keys = reps.select("rid", "sig").mapInArrow(_emit_keys, "key long, rid long")
    groups = keys.groupBy("key").agg(F.min("rid").alias("low"), F.max("rid").alias("high"), F.count("*").alias("members")).where("low < high")
    hits = cut(keys.join(groups, "key"))

    limit = most_distance(percent)
    used = cut(hits.select(F.col("rid").alias("used")).distinct())
    sets = source.join(few_or_shuffled(used), source.id == F.col("used"), "left_semi")
    sets = cut(sets.mapInArrow(_emit_sets(width), "rid long, grams array<long>"))

    stars = hits.select(F.explode(F.array(F.struct(F.col("low").alias("a"), F.col("rid").alias("b")), F.struct(F.col("rid").alias("a"), F.col("high").alias("b")))).alias("p"))
    stars = cut(stars.select("p.a", "p.b").where("a < b").distinct())
    links, hot = _links(stars)
    first = cut(_confirm(_close(links, hot, reps, limit), hot, sets, percent))
    once = cut(components(first))

    sizes = cut(once.groupBy(F.col("root").alias("comp")).agg(F.count("*").alias("size")))  # of components with links
    placed = _beside(_labelled(reps, once), sizes, "comp", "left").select("rid", "n", "sig", "comp", F.coalesce("size", F.lit(1).cast("long")).alias("size"))
    # The pairs of a key with three members have all been compared as stars.
    apart = hits.where("members > 3").select("key", "rid").join(placed, "rid")
    largest = F.struct("size", -F.col("comp"))
    shares = apart.groupBy("key", "comp", "size").agg(F.count("*").alias("rows"))
    mixed = shares.groupBy("key").agg(F.max_by("comp", largest).alias("anchor"), F.max_by("rows", largest).alias("hosts"), F.sum("rows").alias("all"), F.count("*").alias("comps"))
    mixed = cut(mixed.where("comps > 1").select("key", "anchor", "hosts", (F.col("all") - F.col("hosts")).alias("guests")))
    cells = _cells(_beside(apart, mixed, "key").withColumn("guest", F.col("comp") != F.col("anchor")), "key", "anchor")
    meets = cut(cells.applyInArrow(_tile_anchors(limit, percent), "anchor long, rid long").distinct())
    known = sets.join(placed, "rid").where(F.size("grams") == F.col("n"))
    second = _pools(meets, known, sizes).applyInArrow(_tile_links(limit, percent), "a long, b long").distinct()
    roots = components(first.union(second))

    final = _labelled(reps.select("rid", *same), cut(roots))
    back = rows.join(final.hint("shuffle_hash"), same, "left")
    out = back.select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), F.coalesce("comp", "id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("component_id").isNull()))


def keep_one_each(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """docs, all columns, with one document of each group of near duplicates: the least doc_id.

    Of rows that repeat a doc_id one stays; rows without doc_id all stay.
    """
    found = cut(near_duplicates(docs, width, percent))
    gone = cut(found.where(~F.col("kept") & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("__gone")).distinct())
    left = docs.join(few_or_shuffled(gone), docs["doc_id"] == gone["__gone"], "left_anti")
    again = cut(found.where("kept and doc_id is not null").groupBy(F.col("doc_id").alias("__again")).count().where("count > 1").select("__again"))
    if again.isEmpty():
        return left
    many = few_or_shuffled(again)
    once = left.join(many, left["doc_id"] == again["__again"], "left_anti")
    return once.union(left.join(many, left["doc_id"] == again["__again"], "left_semi").dropDuplicates(["doc_id"]))


#: DuckDB SQL of op1 over ``documents``: all pairs that share a shingle, then reachability.
ORACLE = """WITH w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) >= 4 THEN list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i+3], ' ')) WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS g FROM w),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * i >= 80 * (x.n + y.n - i)),
e AS MATERIALIZED (SELECT a, b FROM l UNION SELECT b, a FROM l),
c AS (WITH RECURSIVE r(node, root) AS (SELECT DISTINCT a, a FROM e UNION SELECT e.b, r.root FROM r JOIN e ON e.a = r.node) SELECT node, min(root) AS root FROM r GROUP BY 1)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(c.root, d.doc_id) AS component_id, coalesce(c.root, d.doc_id) = d.doc_id AS kept FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN c ON c.node = d.doc_id"""
