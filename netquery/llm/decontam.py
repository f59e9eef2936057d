"""Benchmark decontamination: which document words lie inside benchmark windows.

Words are runs of digits, letters a-z (A-Z lowered) and characters above U+007F.  A window is ``size`` consecutive
words of an item, or the whole item where it has fewer.  As containment of a window means all its words in their
order, one prefix token is enough: its rarest word over all documents.  Documents' words meet these prefix tokens in a
hash join that never leaves the scan's stage; start and end of the window must lie inside the document, and the words
are compared exactly before anything is shuffled.

The benchmark side is broadcast in blocks of ``block`` windows, so that what is sent has a fixed size; a benchmark of
any size is worked off block by block.  Documents are scanned once for the word counts and once per block.

All of it is DataFrame functions.  Defined cases: a null or wordless text has no words and no hits; a wordless item has
no window; repeated rows, on either side, are judged each; ids may be null; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netquery.llm.common import ascii_lower, row_key, row_mark, settled

#: A-Z are word characters here, as they are lowered only where words are compared
SEPARATORS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


SALTS = 32


def words_of(text: Column) -> Column:
    """The words with their letters as written."""
    return F.array_remove(F.split(F.coalesce(text.cast("string"), F.lit("")), SEPARATORS), "")


def windows_of(benchmark: DataFrame, size: int) -> DataFrame:
    """item_id, w: each window's words joined by spaces."""
    items = benchmark.select("item_id", words_of(ascii_lower(F.col("text"))).alias("words")).filter(F.size("words") > 0)
    each = F.when(F.size("words") < size, F.array("words")).otherwise(
        F.transform(F.sequence(F.lit(1), F.greatest(F.size("words") - (size - 1), F.lit(1))), lambda i: F.slice("words", i, size))
    )
    return items.select("item_id", F.explode(each).alias("ws")).select("item_id", F.array_join("ws", " ").alias("w")).distinct()


def prefix_tokens(docs: DataFrame, windows: DataFrame, block: int) -> list[DataFrame]:
    """Blocks of (token, back, len, w): the rarest word of each window and its place in it."""
    spoken = windows.select("w").distinct().select("w", F.posexplode(F.split("w", " ")).alias("back", "word"))
    spoken = settled(spoken.withColumn("token", F.lower("word")))
    vocabulary = settled(spoken.select("token").distinct())
    n_words, n_windows = vocabulary.count(), spoken.select("w").distinct().count()
    counts = None
    for part in range(max(1, -(-n_words // (8 * block)))):
        own = vocabulary.filter(F.pmod(F.xxhash64("token"), F.lit(max(1, -(-n_words // (8 * block))))) == part)
        seen = docs.select(F.explode(words_of(F.col("text"))).alias("word")).select(F.lower("word").alias("token"))
        found = seen.join(F.broadcast(own), "token").groupBy("token").agg(F.count("*").alias("uses"))
        counts = found if counts is None else counts.union(found)
    # a word that stands in most windows would be one task: windows are salted, counts repeated for each salt
    salted = spoken.withColumn("_s", F.pmod(F.xxhash64("w"), F.lit(SALTS)).cast("int"))
    counts = counts.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    ranked = salted.join(counts, ["token", "_s"], "left").groupBy("w").agg(
        F.min(F.struct(F.coalesce("uses", F.lit(0)).alias("uses"), "token", "back")).alias("x"), F.count("*").cast("int").alias("len")
    )
    chosen = settled(ranked.select("x.token", "x.back", "len", "w"))
    blocks = max(1, -(-n_windows // block))
    return [chosen if blocks == 1 else chosen.filter(F.pmod(F.xxhash64("w"), F.lit(blocks)) == b) for b in range(blocks)]


def find_windows(docs: DataFrame, benchmark: DataFrame, size: int = 13, block: int = 200_000) -> DataFrame:
    """row, mark, doc_id, n_words, start, len, w: the hits of each document, and one row without hit for every row.

    row and mark are hashes of text and id, so that a document is the same one in every block.
    """
    words = docs.select("doc_id", row_key().alias("row"), row_mark().alias("mark"), words_of(F.col("text")).alias("words"))
    out = None
    for tokens in prefix_tokens(docs, windows_of(benchmark, size), block):
        # a word of no letters before the first one stands for the document itself
        each = words.select("doc_id", "row", "mark", "words", F.posexplode(F.concat(F.array(F.lit("")), "words")).alias("at", "word")).withColumn("token", F.lower("word"))
        n = F.size("words")
        begin = F.col("at") - 1 - F.col("back")
        inside = (begin >= 0) & (begin + F.col("len") <= n)  # length and position bounds
        exact = ascii_lower(F.array_join(F.slice("words", begin + 1, F.col("len")), " ")) == F.col("w")
        own = F.broadcast(tokens.withColumnRenamed("token", "rare"))
        met = each.join(own, (F.col("token") == F.col("rare")) & F.when(inside, exact).otherwise(False), "left")
        alone = F.lit(False) if out is not None else F.col("at") == 0
        hits = met.filter(F.col("w").isNotNull() | alone).select("row", "mark", "doc_id", n.cast("long").alias("n_words"), begin.alias("start"), "len", "w")
        out = hits if out is None else out.union(hits)
    return out


def judged(docs: DataFrame, benchmark: DataFrame, size: int = 13, percent: int = 5, block: int = 200_000) -> DataFrame:
    """row, mark, copies, and what judge returns: one row for all rows equal in id and text."""
    found = settled(find_windows(docs, benchmark, size, block))
    key = ["row", "mark"]
    hits = found.filter(F.col("w").isNotNull()).select(*key, "start", (F.col("start") + F.col("len")).alias("end"), "w").distinct()
    line = Window.partitionBy(*key).orderBy("start", "end").rowsBetween(Window.unboundedPreceding, -1)
    covered = F.greatest(F.lit(0), F.col("end") - F.greatest(F.col("start"), F.coalesce(F.max("end").over(line), F.lit(0))))
    n_hit = hits.select(*key, "start", "end").distinct().withColumn("fresh", covered).groupBy(*key).agg(F.sum("fresh").alias("n_hit"))
    items = (
        hits.select(*key, "w").distinct().join(windows_of(benchmark, size), "w").select(*key, "item_id").distinct()
        .groupBy(*key).agg(F.count("*").alias("n_items"), F.array_join(F.array_sort(F.collect_list(F.col("item_id").cast("string"))), ",").alias("ids"))
    )
    each = found.filter(F.col("w").isNull()).groupBy(*key).agg(F.first("doc_id").alias("doc_id"), F.first("n_words").alias("n_words"), F.count("*").alias("copies"))
    hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    return (
        each.join(n_hit, key, "left").join(items, key, "left")
        .select(
            *key, "copies", "doc_id", "n_words", hit.alias("n_hit"), F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"),
            F.sha2(F.coalesce("ids", F.lit("")).cast("binary"), 256).alias("items_sha256"),
            ((hit > 0) & (100 * hit >= percent * F.col("n_words"))).alias("contaminated"),
        )
    )


def judge(docs: DataFrame, benchmark: DataFrame, size: int = 13, percent: int = 5, block: int = 200_000) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated: one row per document."""
    each = judged(docs, benchmark, size, percent, block)
    return each.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).drop("_copy", "row", "mark", "copies")


def spans(docs: DataFrame, benchmark: DataFrame, size: int = 13, block: int = 200_000) -> DataFrame:
    """doc_id, start, end (word positions), item_id of every occurrence."""
    hits = find_windows(docs, benchmark, size, block).filter(F.col("w").isNotNull())
    return hits.join(windows_of(benchmark, size), "w").select("doc_id", "start", (F.col("start") + F.col("len")).alias("end"), "item_id")


def decontaminate(docs: DataFrame, benchmark: DataFrame, size: int = 13, percent: int = 5) -> DataFrame:
    """The documents that are not contaminated; each row is judged by its own text."""
    bad = judged(docs, benchmark, size, percent).filter("contaminated").select(F.col("row").alias("_row"), F.col("mark").alias("_mark"))
    return docs.join(bad.hint("merge"), (row_key() == bad["_row"]) & (row_mark() == bad["_mark"]), "left_anti")
