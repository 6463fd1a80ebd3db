"""Mixing sources to target weights by hierarchical budgeting.

Leaves are (domain, language, source).  Weights go down the tree; where a subtree cannot use its
share, the rest goes to its siblings by weight, and only what they cannot use either goes up to
the ancestors' other children.  Each leaf then takes whole seeded epochs and a token-prefix of
the next: documents in the order of a hash of seed, epoch and id.

The prefix needs no global order: a leaf's hashes fall into BUCKETS ranges, running sums over
the ranges name the one that holds the end, and only its rows are ordered.  The driver holds one
row for each domain and language; the sources of each pair are shared out in a task of their
own.  The choice is applied to documents by their own hash against a table of leaf ends, which is
broadcast as long as it has at most MAX_BROADCAST rows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut
from .sharding import text_key

BUCKETS = 4096
MAX_BROADCAST = 200_000
NONE = "(none)"
LEVELS = ("domain", "lang", "source")


@dataclass
class MixConfig:
    """``weights`` by path from the root, such as ("web",) or ("web", "en", "src0"); 1 if not listed.

    ``share`` is the budget as a fraction of all tokens, ``tokens`` the budget itself; a leaf may
    be taken up to ``epochs`` times over.
    """

    weights: dict[tuple[str, ...], float] = field(default_factory=dict)
    share: float = 1.0
    tokens: int | None = None
    epochs: int = 2
    seed: int = 20240613


def default_domain(source: Column) -> Column:
    """A stand-in for tables without a domain column: the source's trailing number by four names one."""
    number = F.regexp_extract(F.coalesce(source, F.lit("")), "([0-9]{1,9})$", 1)
    names = F.array(*map(F.lit, ("web", "books", "code", "forum")))
    return F.when(number == "", F.lit("other")).otherwise(F.get(names, F.coalesce(number.try_cast("int"), F.lit(0)) % 4))


def token_count(text: Column) -> Column:
    """Words between blanks; a null text has none."""
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def share_out(room: np.ndarray, weight: np.ndarray, budget: int) -> np.ndarray:
    """Whole parts of the budget for siblings, by weight and at most their room; what one cannot use goes to the others.

    Odd units go to the largest fractions, ties to the earlier sibling; weights of zero or less get none.
    """
    given, open_ = np.zeros(len(room), np.int64), weight > 0
    left = min(int(budget), int(room[open_].sum()))
    while left and open_.any():
        part = np.where(open_, left * weight / weight[open_].sum(), 0.0)
        full = open_ & (room <= part)
        if full.any():  # these take all they can; the others share what they leave
            given[full] = room[full]
            left -= int(room[full].sum())
            open_ &= ~full
            continue
        whole = np.floor(part).astype(np.int64)
        odd = left - int(whole[open_].sum())
        order = np.argsort(np.where(open_, whole - part, 1.0), kind="stable")
        whole[order[:odd]] += 1
        return given + np.where(open_, whole, 0)
    return given


def allocate(capacity: dict[tuple[str, ...], int], budget: int, weights: dict[tuple[str, ...], float]) -> dict[tuple[str, ...], int]:
    """Whole tokens for each leaf path, at most its capacity; together the budget or all there is."""

    def divide(paths: list[tuple[str, ...]], budget: int, depth: int) -> dict[tuple[str, ...], int]:
        if len(paths) == 1 and len(paths[0]) == depth:
            return {paths[0]: min(budget, capacity[paths[0]])}
        children: dict[tuple[str, ...], list] = {}
        for p in paths:
            children.setdefault(p[: depth + 1], []).append(p)
        room = np.array([sum(capacity[p] for p in own) for own in children.values()], np.int64)
        weight = np.array([weights.get(c, 1.0) for c in children], float)
        out: dict[tuple[str, ...], int] = {}
        for own, given in zip(children.values(), share_out(room, weight, budget).tolist(), strict=True):
            out |= divide(own, given, depth + 1)
        return out

    return divide(sorted(capacity), budget, 0) if capacity else {}


def _of_sources(weights: dict[tuple[str, ...], float]):
    """The sources of one domain and language with their budgets."""

    def run(key, table):
        domain, lang = (k.as_py() for k in key)
        table = table.sort_by("source")
        names = table.column("source").to_pylist()
        weight = np.array([weights.get((domain, lang, n), 1.0) for n in names], float)
        given = share_out(table.column("room").to_numpy(), weight, table.column("given")[0].as_py())
        return pa.table({"domain": pa.array([domain] * len(names), pa.string()), "lang": pa.array([lang] * len(names), pa.string()), "source": table.column("source"), "available": table.column("available"), "budget": pa.array(given)})

    return run


def _leaf(docs: DataFrame, domain: Column | None) -> list[Column]:
    source = docs["source"].cast("string")
    first = domain if domain is not None else default_domain(source)
    return [F.coalesce(c, F.lit(NONE)) for c in (first, docs["lang"].cast("string"), source)]


def _order(docs: DataFrame, epoch, seed: int) -> tuple[Column, Column]:
    """60 bits of a hash that orders an epoch, and what breaks its ties (documents without id go by text)."""
    tie = F.coalesce(docs["doc_id"].cast("long"), text_key(docs["text"]))
    return text_key(F.concat_ws(":", F.lit(seed), epoch.cast("string"), tie.cast("string"))), tie


def plan(docs: DataFrame, config: MixConfig, domain: Column | None = None) -> DataFrame:
    """(domain, lang, source, available, budget, whole, end_hash, end_tie): what each leaf takes.

    ``whole`` epochs are taken entirely, then the documents of the next whose (hash, tie) is
    below the end; a null end takes none of them.  A prefix ends before the first document that
    would exceed the budget, so a leaf falls short by less than that document.
    """
    spark = docs.sparkSession
    names = list(LEVELS)
    leaf = _leaf(docs, domain)
    hashes = [_order(docs, F.lit(e), config.seed)[0].alias(f"h{e}") for e in range(config.epochs)]
    tie = _order(docs, F.lit(0), config.seed)[1].alias("tie")
    sized = cut(docs.select(*[c.alias(n) for c, n in zip(leaf, names, strict=True)], token_count(docs["text"]).alias("tokens"), tie, *hashes))
    sums = cut(sized.groupBy(names).agg(F.sum("tokens").alias("available")))
    pairs = {(r.domain, r.lang): r.available for r in sums.groupBy("domain", "lang").agg(F.sum("available").alias("available")).collect()}
    budget = config.tokens if config.tokens is not None else int(config.share * sum(pairs.values()))
    given = allocate({p: a * config.epochs for p, a in pairs.items()}, budget, config.weights)
    shares = F.broadcast(spark.createDataFrame([(*p, g) for p, g in given.items()], "domain string, lang string, given long"))  # a row for each domain and language
    roomy = sums.withColumn("room", F.col("available") * config.epochs).join(shares, ["domain", "lang"])
    leaves = roomy.groupBy("domain", "lang").applyInArrow(_of_sources(config.weights), "domain string, lang string, source string, available long, budget long")
    whole = F.when(F.col("available") > 0, F.expr("budget div available")).otherwise(config.epochs).cast("int")
    leaves = cut(leaves.withColumn("whole", whole).withColumn("rest", F.col("budget") - F.col("whole") * F.col("available")))
    small = leaves.count() <= MAX_BROADCAST
    near = lambda rows: F.broadcast(rows) if small else rows.hint("shuffle_hash")  # noqa: E731  at most a row a leaf
    partial = near(leaves.where(F.col("whole") < config.epochs))
    hash_now = F.get(F.array(*[F.col(f"h{e}") for e in range(config.epochs)]), F.col("whole"))
    placed = sized.join(partial, names).select(*names, "rest", "tokens", "tie", hash_now.alias("hash"))
    placed = placed.withColumn("bucket", F.shiftright("hash", 60 - (BUCKETS - 1).bit_length()))
    sums = placed.groupBy(*names, "rest", "bucket").agg(F.sum("tokens").alias("sum"))
    upto = F.sum("sum").over(Window.partitionBy(names).orderBy("bucket"))
    last = sums.withColumn("before", upto - F.col("sum")).withColumn("after", upto).where("after > rest and before <= rest")
    last = last.groupBy(names).agg(F.min(F.struct("bucket", "before")).alias("last")).select(*names, F.col("last.bucket").alias("bucket"), F.col("last.before").alias("before"))
    inside = placed.join(near(last), [*names, "bucket"])
    grouped = inside.groupBy(*names, "rest", "before", "hash", "tie").agg(F.sum("tokens").alias("sum"))
    run = F.sum("sum").over(Window.partitionBy(names).orderBy("hash", "tie"))
    ends = grouped.withColumn("upto", F.col("before") + run).where("upto > rest")
    ends = ends.groupBy(names).agg(F.min(F.struct("hash", "tie")).alias("end"))
    return cut(leaves.join(ends, names, "left").select(*names, "available", "budget", "whole", F.col("end.hash").alias("end_hash"), F.col("end.tie").alias("end_tie")))


def mix(docs: DataFrame, config: MixConfig, domain: Column | None = None, epoch: str | None = "epoch") -> DataFrame:
    """Rows of docs once for each epoch that takes them, with the epoch's number unless it is None.

    Null languages and sources are leaves of their own; null and empty texts have no tokens and
    go with any epoch prefix that reaches them.  Repeated rows are taken together.  An empty
    table gives none, all columns stay.
    """
    chosen = plan(docs, config, domain)
    near = F.broadcast if chosen.count() <= MAX_BROADCAST else (lambda rows: rows.hint("shuffle_hash"))
    chosen = near(chosen.select(*[F.col(n).alias(f"__{n}") for n in LEVELS], "whole", "end_hash", "end_tie").withColumnsRenamed({"whole": "__whole", "end_hash": "__end_hash", "end_tie": "__end_tie"}))
    leaf = _leaf(docs, domain)
    joined = docs.join(chosen, (leaf[0] == F.col("__domain")) & (leaf[1] == F.col("__lang")) & (leaf[2] == F.col("__source")))
    h, tie = _order(docs, F.col("__whole"), config.seed)
    end = F.col("__end_hash")
    below = (h < end) | ((h == end) & (tie < F.col("__end_tie")))
    times = F.col("__whole") + F.coalesce(below, F.lit(False)).cast("int")
    epochs = F.explode(F.when(times > 0, F.sequence(F.lit(0), times - 1)).otherwise(F.array().cast("array<int>")))
    out = joined.select(*[docs[c] for c in docs.columns], epochs.alias("__epoch"))
    return out.drop("__epoch") if epoch is None else out.withColumnRenamed("__epoch", epoch)


#: Production weights: languages evenly within a domain, the web damped against edited text.
PRODUCTION = MixConfig(weights={("web",): 3.0, ("books",): 2.0, ("code",): 2.0, ("forum",): 1.0}, share=0.9, epochs=2)
#: In the pipeline no document is repeated.
PIPELINE = MixConfig(weights=PRODUCTION.weights, share=0.9, epochs=1)


def digest(docs: DataFrame) -> DataFrame:
    """(doc_id, domain, lang, source, tokens, epoch) of every document that the mix takes."""
    mixed = mix(docs.select("doc_id", "lang", "source", "text"), PRODUCTION)
    leaf = _leaf(mixed, None)
    return mixed.select("doc_id", leaf[0].alias("domain"), leaf[1].alias("lang"), leaf[2].alias("source"), token_count(mixed["text"]).alias("tokens"), "epoch")


def _level_sql(name: str, rows: str, parent: list[str], child: str, weight: str) -> str:
    """CTE ``name``: rows (parent..., child, room, budget) with ``given``, each child's share of its parent's budget.

    In order of room by weight those that are full come first; the rest go by weight, odd units by fraction.
    """
    by = f"PARTITION BY {', '.join(parent)}" if parent else ""
    keys = ", ".join([*parent, child])
    return f"""{name}0 AS (SELECT *, {weight} AS w, least(budget, sum(room) OVER ({by})) AS most FROM ({rows})),
{name}1 AS (SELECT *, room <= (most - coalesce(sum(room) OVER ({by} ORDER BY room / w, {child} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE * w / sum(w) OVER ({by} ORDER BY room / w, {child} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS fits FROM {name}0),
{name}2 AS (SELECT *, bool_and(fits) OVER ({by} ORDER BY room / w, {child} ROWS UNBOUNDED PRECEDING) AS filled FROM {name}1),
{name}3 AS (SELECT *, most - coalesce(sum(room) FILTER (filled) OVER ({by}), 0) AS rest, (most - coalesce(sum(room) FILTER (filled) OVER ({by}), 0))::DOUBLE * w / sum(w) FILTER (NOT filled) OVER ({by}) AS part FROM {name}2),
{name} AS (SELECT {keys}, (CASE WHEN filled THEN room ELSE floor(part) + (row_number() OVER ({by + ', filled' if by else 'PARTITION BY filled'} ORDER BY floor(part) - part, {child}) <= rest - sum(floor(part)) FILTER (NOT filled) OVER ({by}))::INT END)::BIGINT AS given FROM {name}3)"""


def oracle(config: MixConfig = PRODUCTION) -> str:
    """DuckDB SQL of the digest over ``documents`` for weights by domain."""
    weight = "CASE domain " + " ".join(f"WHEN '{path[0]}' THEN {float(w)}::DOUBLE" for path, w in config.weights.items()) + " ELSE 1.0::DOUBLE END"
    key = lambda x: f"('0x' || substr(md5({x}), 1, 15))::BIGINT"
    number = "regexp_extract(coalesce(source, ''), '([0-9]{1,9})$', 1)"
    one = "1.0::DOUBLE"
    return f"""WITH d AS (SELECT doc_id, CASE WHEN {number} = '' THEN 'other' ELSE ['web', 'books', 'code', 'forum'][{number}::INT % 4 + 1] END AS domain, coalesce(lang, '{NONE}') AS lang, coalesce(source, '{NONE}') AS source,
  len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS tokens, coalesce(doc_id, {key("coalesce(text, '')")}) AS tie FROM documents),
l AS (SELECT domain, lang, source, sum(tokens)::BIGINT AS available, sum(tokens)::BIGINT * {config.epochs} AS room FROM d GROUP BY ALL),
{_level_sql("x", f"SELECT domain, sum(room) AS room, (SELECT floor({config.share}::DOUBLE * sum(available))::BIGINT FROM l) AS budget FROM l GROUP BY 1", [], "domain", weight)},
{_level_sql("y", "SELECT domain, lang, sum(room) AS room, any_value(given) AS budget FROM l JOIN x USING (domain) GROUP BY 1, 2", ["domain"], "lang", one)},
{_level_sql("z", "SELECT domain, lang, source, room, given AS budget FROM l JOIN y USING (domain, lang)", ["domain", "lang"], "source", one)},
b AS (SELECT l.*, given, CASE WHEN available > 0 THEN given // available ELSE {config.epochs} END AS whole FROM l JOIN z USING (domain, lang, source)),
e AS (SELECT d.*, whole, given - whole * available AS rest, epoch, {key(f"concat_ws(':', {config.seed}, epoch, tie)")} AS hash FROM d JOIN b USING (domain, lang, source), (SELECT unnest(range({config.epochs})) AS epoch)),
r AS (SELECT *, sum(tokens) OVER (PARTITION BY domain, lang, source, epoch ORDER BY hash, tie) AS upto FROM e)
SELECT doc_id, domain, lang, source, tokens::BIGINT AS tokens, epoch::INT AS epoch FROM r WHERE epoch < whole OR epoch = whole AND upto <= rest"""
