"""Line deduplication: range-partitioned hashes, first occurrences streamed in order of document.

Only 128-bit hashes, ids and positions of lines are shuffled.  They are range-partitioned by
hash, turned by a salt of the document, and sorted by document and position, so a line that a
third of all documents hold is spread over many tasks; a second pass compares the few rows that
are first under their salt.  Hashes are uniform: ranges of equal width need no sampling pass.  What comes back is a sparse bitmap of dropped lines for each document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BLANKS = " \t\n\x0b\x0c\r"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def line_key(line: Column) -> Column:
    """The line without blanks at its ends and with A-Z, but no other letter, in lower case."""
    bare = F.btrim(line, F.lit(BLANKS))
    return F.when(F.octet_length(bare) == F.length(bare), F.lower(bare)).otherwise(F.translate(bare, _UPPER, _LOWER))


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def dropped_lines(docs: DataFrame, least_chars: int = 10) -> DataFrame:
    """(doc_id, text_hash, words): for each document that loses lines, a sparse bitmap of them.

    Word w, bit b of ``words`` (array of struct<word, bits>) stands for line 64 * w + b; words
    that are not listed lose nothing.  A line goes if its key has at least ``least_chars`` code
    points and a document with a smaller doc_id holds the key too; repeats inside the first
    document stay.  Null and empty texts are one empty line, which always stays, and rows
    without doc_id take no part.  Rows that repeat a doc_id are told apart by text_hash.
    """
    spark = docs.sparkSession
    salts = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = docs.where("doc_id is not null").select("doc_id", F.xxhash64("text").alias("text_hash"), F.posexplode(lines_of(docs["text"])).alias("pos", "line"))
    keyed = rows.select("doc_id", "text_hash", "pos", line_key(F.col("line")).alias("key")).where(F.length("key") >= least_chars)
    keyed = keyed.select(
        F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(7), "key").alias("h2"),
        F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int").alias("salt"), "doc_id", "text_hash", "pos",
    )
    in_salt = Window.partitionBy("range", "h1", "h2", "salt").orderBy("doc_id", "pos")
    # Each salt turns the circle of hashes by its share, so a hot line lies in as many ranges as there are salts.
    turned = F.pmod(F.shiftrightunsigned("h1", 33) + F.col("salt") * (2**31 // salts), F.lit(2**31))
    ranged = keyed.withColumn("range", F.shiftright(turned * salts, 31).cast("int")).repartitionById(salts, F.col("range"))
    local = ranged.withColumn("late", F.col("doc_id") > F.first("doc_id").over(in_salt))
    # A late row is decided: it goes on under a key of its own, away from a hot group.
    group = F.when(F.col("late"), F.xxhash64("doc_id", "pos")).otherwise(F.col("h1"))
    local = local.withColumn("h1", group)
    over_all = Window.partitionBy("h1", "h2", "late").orderBy("doc_id", "pos")
    final = local.withColumn("gone", F.col("late") | (F.col("doc_id") > F.first("doc_id").over(over_all))).where("gone")
    words = final.groupBy("doc_id", "text_hash", F.expr("pos div 64").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(pos % 64 as int))")).alias("bits"))
    return words.groupBy("doc_id", "text_hash").agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("words"))


def _applied(docs: DataFrame, dropped: DataFrame) -> tuple[DataFrame, Column, Column, Column]:
    """docs beside their bitmaps, and the columns of remaining text, lines and dropped lines of each row."""
    marks = dropped.select(
        F.col("doc_id").alias("id"), F.col("text_hash").alias("hash"), F.map_from_entries("words").alias("words"),
        F.aggregate("words", F.lit(0).cast("long"), lambda a, w: a + F.bit_count(w["bits"])).alias("n"),
    ).select(F.struct("id", "hash", "words", "n").alias("m"))
    mark = marks["m"]  # no name of docs can clash with what is inside
    joined = docs.join(marks.hint("shuffle_hash"), (docs["doc_id"] == mark["id"]) & (F.xxhash64(docs["text"]) == mark["hash"]), "left")
    word = lambda i: F.coalesce(mark["words"][F.floor(i / 64)], F.lit(0).cast("long"))
    stays = lambda x, i: F.getbit(word(i), F.pmod(i, F.lit(64))) == 0
    lines = lines_of(docs["text"])
    kept = F.when(mark.isNull(), F.coalesce(docs["text"], F.lit(""))).otherwise(F.array_join(F.filter(lines, stays), "\n"))
    return joined, kept, F.size(lines).cast("long"), F.coalesce(mark["n"], F.lit(0).cast("long"))


def dedup_lines(docs: DataFrame, least_chars: int = 10) -> DataFrame:
    """docs with repeated lines taken out of their texts; rows and other columns stay, whatever their names."""
    joined, kept, _, _ = _applied(docs, dropped_lines(docs, least_chars))
    return joined.select(*[kept.alias(c) if c == "text" else docs[c] for c in docs.columns])


def digest(docs: DataFrame) -> DataFrame:
    """(doc_id, n_lines, n_dropped, kept_sha256) of every row of docs; n_lines counts the lines before dropping."""
    joined, kept, lines, dropped = _applied(docs, dropped_lines(docs))
    return joined.select(docs["doc_id"], lines.alias("n_lines"), dropped.alias("n_dropped"), F.sha2(kept, 256).alias("kept_sha256"))


ORACLE = """WITH lines AS (
  SELECT doc_id, i, line, translate(regexp_replace(regexp_replace(line, '^[\\x20\\x09-\\x0D]+', ''), '[\\x20\\x09-\\x0D]+$', ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
  FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS i FROM documents)),
firsts AS (SELECT key, min(doc_id) AS first_doc FROM lines WHERE length(key) >= 10 GROUP BY key)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '')) AS kept_sha256
FROM (SELECT doc_id, i, line, coalesce(doc_id > first_doc, false) AS gone FROM lines LEFT JOIN firsts USING (key)) GROUP BY doc_id"""
