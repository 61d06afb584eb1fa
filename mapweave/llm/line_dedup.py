"""Removal of lines that many documents share, with DataFrame functions only.

1. Texts are split once. Each line becomes two 64-bit hashes of its key, the document, a hash of the text and the
   place: narrow rows that are written to the shared folder, so that texts are not read again to find common lines.
2. The rows are range-partitioned by hash and document, and sorted in each range by hash, document and place. One pass
   over a range meets the first occurrence of a key in a document and counts it; a key that a third of all lines
   have is spread over many ranges, and only its partial counts meet.
3. Lines of common keys meet them again: hot keys are broadcast (there can't be more than a fixed number of them),
   the others meet by a shuffle in which no key is large.
4. Every document that loses lines gets a keep bitmap: an array of (word number, 63 bits), 1 where the line stays,
   compressed by leaving out the words in which all lines stay. Texts meet their bitmap at the end and give
   up the other lines, in time linear in their lines.

A line's key is the line without the white space [\\x20\\x09-\\x0D] at both ends and with A-Z lower-cased. Keys of at
least ``min_chars`` code points that occur in at least ``min_docs`` documents lose all their lines. Null and empty
texts are one empty line, which is never dropped while ``min_chars`` is over 0; a document that loses all its lines
keeps an empty text. Documents are told apart by id: rows that repeat an id count as one document, and each of them
loses the lines. A null id counts as one document. An empty table gives an empty table. Other columns stay as they
are, whatever their names."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from mapweave.llm.common import Materialised, join_split

BLANKS = " \t\n\x0b\x0c\r"
WORD_BITS = 63
ALL_KEPT = (1 << WORD_BITS) - 1
MIN_CHARS, MIN_DOCS = 1, 10


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def keys_of(text: Column, min_chars: int) -> Column:
    """The key of every line; null for keys under ``min_chars``. A-Z are lower-cased on the bytes taken as Latin-1
    letters. That lowers the first byte of some other characters too, but keeps different keys different: the number
    of bytes that follow in a character still tells the first byte."""
    bare = F.transform(lines_of(text), lambda line: F.btrim(line, F.lit(BLANKS)))
    return F.transform(bare, lambda b: F.when(F.length(b) >= min_chars, F.lower(F.decode(b.cast("binary"), "ISO-8859-1"))))


def line_hashes(df: DataFrame, id_col: str, text_col: str, min_chars: int) -> DataFrame:
    """One row per line with a key of ``min_chars`` code points or more: h1, h2, doc, text_hash, place (from 0)."""
    text = F.col(f"`{text_col}`")
    # hashed below the generator: beside it a text would be hashed once a line
    rows = df.select(F.col(f"`{id_col}`").alias("doc"), text.alias("text"), F.xxhash64(F.coalesce(text, F.lit(""))).alias("text_hash"))
    lines = rows.select("doc", "text_hash", F.posexplode(keys_of(F.col("text"), min_chars)).alias("place", "key"))
    return lines.filter("key is not null").select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(7), F.col("key")).alias("h2"), "doc", "text_hash", "place")


def common_keys(lines: DataFrame, min_docs: int) -> DataFrame:
    """h1, h2 and docs of the keys found in ``min_docs`` documents or more, counted by first occurrences in
    range-partitioned order."""
    n = int(lines.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = lines.select("h1", "h2", "doc", "place").repartitionByRange(n, "h1", "h2", "doc")
    # the window needs the rows in this order, so the sort stays in the plan; the ranges already hold its groups whole
    place = F.row_number().over(Window.partitionBy("h1", "h2", "doc").orderBy("place"))
    firsts = ordered.withColumn("occurrence", place).filter(F.col("occurrence") == 1)
    return firsts.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("docs")).filter(F.col("docs") >= min_docs)


def keep_bitmaps(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """doc, text_hash and ``words``: the keep bitmap as an array of structs (word, bits) in order, bit i of word w being
    line 63 w + i; words that aren't listed keep all their lines, and documents without a row keep all their words.
    Rows that repeat an id with other texts are told apart by ``text_hash``."""
    lines = Materialised(line_hashes(df, id_col, text_col, min_chars), "lines").df
    common = Materialised(common_keys(lines, min_docs), "common").df
    dropped = join_split(lines, common, ["h1", "h2"], "docs", lines.count(), "left_semi")
    bits = dropped.select("doc", "text_hash", F.floor(F.col("place") / WORD_BITS).cast("int").alias("word"), F.expr(f"shiftleft(1L, place % {WORD_BITS})").alias("bit"))
    words = bits.groupBy("doc", "text_hash", "word").agg((F.lit(ALL_KEPT) - F.bit_or("bit")).alias("bits"))
    return words.groupBy("doc", "text_hash").agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("words"))


def line_flags(words: Column) -> Column:
    """1 or 0 for each line up to the last word that a keep bitmap lists."""
    before = F.concat(F.array(F.lit(-1)), F.transform(words, lambda w: w["word"]))
    dense = F.flatten(F.transform(F.arrays_zip(words.alias("w"), before.alias("last")), lambda e: F.when(e["w"].isNull(), F.array().cast("array<bigint>")).otherwise(F.concat(F.array_repeat(F.lit(ALL_KEPT), e["w"]["word"] - e["last"] - 1), F.array(e["w"]["bits"])))))
    places = F.sequence(F.lit(0), F.lit(WORD_BITS - 1))
    return F.flatten(F.transform(dense, lambda bits: F.transform(places, lambda i: F.getbit(bits, i))))


def deduplicate(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, with_bitmap: bool = False) -> DataFrame:
    """``df`` with its text replaced by the lines that stay. ``with_bitmap`` adds three columns, whose names must be free:
    n_lines, n_dropped (both bigint) and keep_bitmap (null where all lines stay)."""
    names, at, text_at = df.columns, df.columns.index(id_col), df.columns.index(text_col)
    made = ["n_lines", "n_dropped", "keep_bitmap"]
    if with_bitmap and (taken := set(made) & set(names)):
        raise ValueError(f"columns {sorted(taken)} exist")
    # columns travel by place, so no name of theirs can meet one of these
    own = df.toDF(*[f"c{i}" for i in range(len(names))])
    text = F.col(f"c{text_at}")
    bitmaps = keep_bitmaps(own, f"c{at}", f"c{text_at}", min_chars, min_docs)
    met = own.withColumn("own_hash", F.xxhash64(F.coalesce(text, F.lit("")))).join(bitmaps, F.col(f"c{at}").eqNullSafe(F.col("doc")) & (F.col("own_hash") == F.col("text_hash")), "left")
    flagged = met.withColumn("flags", line_flags(F.col("words")))
    pairs = F.filter(F.arrays_zip(lines_of(text).alias("line"), F.col("flags").alias("flag")), lambda e: e["line"].isNotNull() & (F.coalesce(e["flag"], F.lit(1)) == 1))
    kept = F.when(F.col("words").isNull(), text).otherwise(F.array_join(F.transform(pairs, lambda e: e["line"]), "\n"))
    n_dropped = F.coalesce(F.aggregate("words", F.lit(0), lambda total, w: total + WORD_BITS - F.bit_count(w["bits"])), F.lit(0))
    extra = [F.size(lines_of(text)).cast("bigint").alias("n_lines"), n_dropped.cast("bigint").alias("n_dropped"), F.col("words").alias("keep_bitmap")]
    return flagged.select(*[(kept if i == text_at else F.col(f"c{i}")).alias(name) for i, name in enumerate(names)], *(extra if with_bitmap else []))
