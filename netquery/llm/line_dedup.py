"""Line dedup: repeated lines leave all documents but the one with the largest id.

A line's key is the line stripped of white space at both ends, A-Z lowered.  Keys of at least ``min_chars`` code
points found in at least ``min_docs`` different documents are dropped everywhere but in the largest doc_id.

Only hashes move: 128-bit key hashes are range-partitioned together with the document id, so that a frequent key is
cut over many partitions, and sorted by document; one pass over the sorted stream looks two rows back and one ahead to
tell first occurrences and keys with enough documents.  The last and first rows of neighbouring partitions (three
rows each, so bounded by the number of partitions) carry runs across the cuts.  The result is a compressed bitmap per
document: its 64-line words that lost a line, all other words being full.

Everything here is DataFrame functions.  Defined cases: a null or empty text is one empty line; rows with equal id and
equal text share one bitmap, rows with equal id and different texts count as one document and are each cut by their
own lines; a null id holds lines but is never the largest; empty tables give empty results; other columns pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netquery.llm.common import BLANKS, ascii_lower, partitions, settled


def _text() -> Column:
    return F.coalesce(F.col("text").cast("string"), F.lit(""))


def _same(a: DataFrame, b: DataFrame) -> Column:
    return a["doc_id"].eqNullSafe(b["doc_id"]) & (a["text_hash"] == b["text_hash"])


def keyed_lines(docs: DataFrame, min_chars: int) -> DataFrame:
    """h1, h2, doc_id, at (array of text_hash and position): one row per key and document."""
    lines = docs.select("doc_id", F.xxhash64(_text()).alias("text_hash"), F.posexplode(F.split(_text(), "\n")).alias("pos", "line"))
    bare = lines.select("doc_id", "text_hash", "pos", F.btrim("line", F.lit(BLANKS)).alias("bare")).filter(F.char_length("bare") >= min_chars)
    key = ascii_lower(F.col("bare"))
    hashed = bare.select("doc_id", "text_hash", "pos", F.xxhash64(key).alias("h1"), F.xxhash64(F.lit(7), key).alias("h2"))
    return hashed.groupBy("h1", "h2", "doc_id").agg(F.collect_list(F.struct("text_hash", "pos")).alias("at"))


def dropped_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """doc_id, text_hash, pos of every line that goes."""
    spark = docs.sparkSession
    order = ["h1", "h2", F.desc_nulls_last("doc_id")]
    ranged = keyed_lines(docs, min_chars).repartitionByRange(partitions(spark), *order).sortWithinPartitions(*order)
    rows = settled(ranged.withColumn("part", F.spark_partition_id()).withColumn("seq", F.monotonically_increasing_id()))
    back = max(1, min_docs - 1)
    # the edges: the last `back` and first `back` rows of each partition
    edge = Window.partitionBy("part")
    spans = rows.groupBy("part").agg(F.min("seq").alias("lo"), F.max("seq").alias("hi"))
    edges = rows.join(F.broadcast(spans), "part").filter((F.col("seq") - F.col("lo") < back) | (F.col("hi") - F.col("seq") < back)).select("part", "seq", "h1", "h2").orderBy("seq").collect()
    ghosts, at = [], 0
    while at < len(edges):
        part, end = edges[at]["part"], at
        while end < len(edges) and edges[end]["part"] == part:
            end += 1
        ghosts += [(part, e["seq"], e["h1"], e["h2"]) for e in edges[max(0, at - back) : at] + edges[end : end + back]]
        at = end
    carried = spark.createDataFrame(ghosts, "part int, seq long, h1 long, h2 long").withColumns({"ghost": F.lit(True), "doc_id": F.lit(None).cast(rows.schema["doc_id"].dataType), "at": F.lit(None).cast(rows.schema["at"].dataType)})
    stream = edge.orderBy("seq")
    key = F.struct("h1", "h2")

    def same(step: int) -> Column:
        other = F.lag(key, step).over(stream) if step > 0 else F.lead(key, -step).over(stream)
        return F.coalesce(other == key, F.lit(False))

    # a run has min_docs rows if some window of them around this row is one key; not the first if the row before has it
    enough = F.lit(False)
    for behind in range(1, back + 1):
        window = same(behind) if behind == back else same(behind) & same(behind - back)
        enough = enough | window
    if min_docs <= 1:
        enough = F.lit(True)
    gone = (
        rows.withColumn("ghost", F.lit(False))
        .unionByName(carried)
        .withColumn("gone", same(1) & enough)
        .filter("gone and not ghost")
    )
    return gone.select("doc_id", F.explode("at").alias("x")).select("doc_id", "x.text_hash", "x.pos")


def keep_bitmaps(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """doc_id, text_hash, keep_bitmap: array of (word, bits); bit i of a word is line 64 * word + i, absent words are full."""
    lost = dropped_lines(docs, min_chars, min_docs)
    bit = F.expr("shiftleft(1L, pos % 64)")
    words = lost.groupBy("doc_id", "text_hash", F.expr("cast(pos div 64 as int)").alias("word")).agg(F.bitwise_not(F.bit_or(bit)).alias("bits"))
    return words.groupBy("doc_id", "text_hash").agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("keep_bitmap"))


def with_bitmaps(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """_doc (a struct of all columns) and its keep_bitmap; null where every line stays."""
    maps = keep_bitmaps(docs, min_chars, min_docs)
    whole = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("_doc")
    named = docs.select("doc_id", F.xxhash64(_text()).alias("text_hash"), whole)
    return named.join(maps.hint("merge"), _same(named, maps), "left").select("_doc", "keep_bitmap")


def kept_lines(lines: Column, keep_bitmap: Column) -> Column:
    """The lines whose bit is set."""
    return F.when(keep_bitmap.isNull(), lines).otherwise(_filtered(lines, F.map_from_entries(keep_bitmap)))


def _filtered(lines: Column, words: Column) -> Column:
    def stays(_, i: Column) -> Column:
        bits = F.coalesce(F.element_at(words, F.floor(i / 64).cast("int")), F.lit(-1).cast("long"))
        return F.getbit(bits, i % 64) == 1

    return F.filter(lines, stays)


def dedup_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """docs with text made of the lines that stay; n_lines and n_dropped are added, or replace columns of these names."""
    marked = with_bitmaps(docs, min_chars, min_docs)
    text = F.coalesce(F.col("_doc.text").cast("string"), F.lit(""))
    kept = marked.withColumn("all_lines", F.split(text, "\n")).withColumn("left_lines", kept_lines(F.col("all_lines"), F.col("keep_bitmap")))
    others = [F.col(f"_doc.`{c}`") for c in docs.columns if c not in ("text", "n_lines", "n_dropped")]
    return kept.select(
        *others,
        F.when(F.col("keep_bitmap").isNull(), F.col("_doc.text")).otherwise(F.array_join("left_lines", "\n")).alias("text"),
        F.size("all_lines").cast("long").alias("n_lines"),
        (F.size("all_lines") - F.size("left_lines")).cast("long").alias("n_dropped"),
    )
