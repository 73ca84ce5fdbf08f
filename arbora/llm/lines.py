"""Line deduplication in DataFrame functions only; the result is a keep bitmap per document.

Keys are lines stripped of white space with A-Z lower-cased; only keys of `min_chars` code points
and more count.  Keys travel as 128-bit hashes.  First each hash is summarised (documents that
hold it, the largest of them); summaries are combined before they are shuffled.  Then hashes are
range-partitioned, each key's summary before its occurrences in order of document and position,
and streamed: an occurrence outside its key's keeper is dropped.  A salt from the document deals
every key out to SALTS groups with a summary each, so a line of a third of all documents is no hot
group.  What goes back to a document is a sparse bitmap: one 64-bit word for each 64 lines of
which any is dropped.  Text never moves with keys.

Defined cases: null or empty text is one empty line and keeps it; a very long text is split into
its lines like any other; rows that share a doc_id are one document when documents are counted,
but each loses its own lines only; rows without id count for nothing and keep every line; other
columns pass through; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .frames import free_name, table, text_key

BLANK = " \t\n\x0b\x0c\r"
UPPER, LOWERED = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Groups that the occurrences of one key are dealt out to.
SALTS = 16


def split_lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def line_key(line: Column) -> Column:
    bare = F.btrim(line, F.lit(BLANK))
    # lower() also changes other letters, so it serves only where there are none
    return F.when(F.length(bare) == F.octet_length(bare), F.lower(bare)).otherwise(F.translate(bare, UPPER, LOWERED))


def occurrences(docs: DataFrame, min_chars: int) -> DataFrame:
    """doc_id, key (of the text), position and hash (h, g) of every line that counts."""
    long_enough = F.filter(
        F.transform(split_lines(F.col("text")), lambda x, i: F.struct(i.alias("i"), F.btrim(x, F.lit(BLANK)).alias("x"))),
        lambda s: F.length(s["x"]) >= min_chars,
    )
    own = docs.where(F.col("doc_id").isNotNull())
    lines = own.select(F.col("doc_id").cast("long").alias("doc_id"), text_key().alias("key"), F.explode(long_enough).alias("s")).select("doc_id", "key", F.col("s.i").alias("i"), line_key(F.col("s.x")).alias("k"))
    return lines.select("doc_id", "key", "i", F.xxhash64("k").alias("h"), F.xxhash64(F.lit(11), "k").alias("g"))


def repeated_keys(lines: DataFrame, min_docs: int) -> DataFrame:
    """h, g, keeper: keys held by at least `min_docs` documents, and the largest of these."""
    pairs = lines.groupBy("h", "g", "doc_id").agg(F.lit(1).alias("one"))
    found = pairs.groupBy("h", "g").agg(F.count("one").alias("n"), F.max("doc_id").alias("keeper"))
    return found.where(F.col("n") >= min_docs).select("h", "g", "keeper")


def later_occurrences(lines: DataFrame, keys: DataFrame, salts: int = SALTS) -> DataFrame:
    """doc_id, key, i of the occurrences that are not in their key's keeper."""
    none = F.lit(None).cast("long")
    heads = keys.select("h", "g", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), "keeper", none.alias("doc_id"), none.alias("key"), F.lit(-1).alias("i"))
    rest = lines.select("h", "g", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int").alias("salt"), none.alias("keeper"), "doc_id", "key", "i")
    n = int(lines.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    w = Window.partitionBy("h", "g", "salt").orderBy(F.asc_nulls_first("doc_id"), "i").rowsBetween(Window.unboundedPreceding, 0)
    streamed = heads.unionByName(rest).repartitionByRange(n, "h", "g", "salt").withColumn("keeper", F.first("keeper", ignorenulls=True).over(w))
    return streamed.where("doc_id < keeper").select("doc_id", "key", "i")


def line_bitmaps(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """doc_id, key, dropped: map of word number to the bits of its dropped lines; only documents that drop."""
    lines = occurrences(docs, min_chars)
    gone = later_occurrences(lines, repeated_keys(lines, min_docs))
    words = gone.groupBy("doc_id", "key", F.expr("i div 64").cast("int").alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(i % 64 as int))")).alias("bits"))
    return words.groupBy("doc_id", "key").agg(F.map_from_entries(F.collect_list(F.struct("w", "bits"))).alias("dropped"))


def is_dropped(dropped: Column, i: Column) -> Column:
    """Whether line i is set in a sparse bitmap (null: nothing is)."""
    word = F.try_element_at(dropped, F.floor(i / 64).cast("int"))
    return F.coalesce(F.call_function("shiftright", word, (i % 64).cast("int")).bitwiseAND(F.lit(1)) == 1, F.lit(False))


def keep_bitmaps(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, columns: tuple[str, ...] = ("doc_id", "text"), name: str = "dropped") -> DataFrame:
    """The rows with their bitmaps in a column `name`; null where a document keeps every line."""
    own, key = free_name([*docs.columns, name], "_doc"), free_name([*docs.columns, name], "_key")
    mine = free_name([*docs.columns, name, key], "_text")
    bitmaps = line_bitmaps(docs, min_chars, min_docs).select(F.col("doc_id").alias(own), F.col("key").alias(key), F.col("dropped").alias(name))
    left = docs.select(*columns, text_key().alias(mine))
    return left.join(bitmaps.hint("shuffle_hash"), (left["doc_id"].cast("long") == bitmaps[own]) & (left[mine] == bitmaps[key]), "left").drop(own, key, mine)


def kept_lines(text: Column, dropped: Column) -> Column:
    return F.when(dropped.isNull(), split_lines(text)).otherwise(F.filter(split_lines(text), lambda x, i: ~is_dropped(dropped, i)))


def dedup_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """The documents (all columns) without their dropped lines; an n_chars column follows the text."""
    others = tuple(docs.columns)
    name = free_name(docs.columns, "dropped")
    gone = F.col(name)
    out = keep_bitmaps(docs, min_chars, min_docs, others, name)
    out = out.withColumn("text", F.when(gone.isNull(), F.col("text")).otherwise(F.array_join(kept_lines(F.col("text"), gone), "\n")))
    if "n_chars" in others:
        out = out.withColumn("n_chars", F.when(gone.isNull(), F.col("n_chars")).otherwise(F.length("text")).cast(docs.schema["n_chars"].dataType))
    return out.select(*others)


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    marked = keep_bitmaps(table(spark, sf_dir, "documents"))
    text = F.when(F.col("dropped").isNull(), F.coalesce(F.col("text"), F.lit(""))).otherwise(F.array_join(kept_lines(F.col("text"), F.col("dropped")), "\n"))
    n_dropped = F.coalesce(F.aggregate(F.map_values("dropped"), F.lit(0), lambda s, x: s + F.bit_count(x)), F.lit(0))
    return marked.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.size(split_lines(F.col("text"))).cast("long").alias("n_lines"),
        n_dropped.cast("long").alias("n_dropped"),
        F.sha2(text.cast("binary"), 256).alias("kept_sha256"),
    )


ORACLE = """
with lines as (
  select doc_id, n, i, s, length(k) >= 40 as counts, k from (
    select doc_id, len(l) as n, i, l[i] as s,
           translate(trim(l[i], ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as k
    from (select doc_id, string_split(coalesce(text, ''), chr(10)) as l from documents), unnest(range(1, len(l) + 1)) as u(i))),
keys as (select k, max(doc_id) as keeper from lines where counts group by k having count(distinct doc_id) >= 5),
marked as (select l.*, x.keeper is not null and doc_id < x.keeper as gone from lines l left join keys x on l.counts and l.k = x.k)
select doc_id, cast(max(n) as bigint) as n_lines, cast(sum(gone::int) as bigint) as n_dropped,
       sha256(coalesce(string_agg(s, chr(10) order by i) filter (not gone), '')) as kept_sha256
from marked group by doc_id
"""
