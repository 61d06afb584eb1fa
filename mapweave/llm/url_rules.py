"""URL filtering by hashed expressions.

A url is expanded into expressions: every suffix of its host at label boundaries joined with the prefixes of its
path. Expressions meet the rules in an equi-join on the first four bytes of their SHA-256; the full digest and the
strings confirm a hit, and the longest rule wins (then the longer host, then the larger string). Path prefixes are
made only at lengths that some rule has, so the expansion is complete and small.

Null urls and urls without "://" have an empty host and path and meet rules with an empty host only if there are
any. A rule's host must be a suffix at a label boundary; the path must start with the rule's. Null hosts and paths of
rules are empty. Rules that repeat a host and path count once; if their verdicts differ, the alphabetically first
counts (allow before block). Repeated rows stay repeated, with a null id too. Without rules every url gets the default;
an empty table gives an empty table. Other columns are not read. Rules are broadcast up to ``BROADCAST_BYTES`` bytes
and joined by shuffle beyond."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of all rules that are sent to every worker at most.
BROADCAST_BYTES = 32 << 20
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    """Lower-cased (A-Z) text between the first "://" and the next "/", "?" or "#"."""
    after = F.when(F.instr(url, "://") > 0, F.expr("substring(_url, instr(_url, '://') + 3)"))
    return F.coalesce(F.translate(F.regexp_extract(after, r"^([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    """Text from the end of the host to "?", "#" or the end."""
    after = F.when(F.instr(url, "://") > 0, F.expr("substring(_url, instr(_url, '://') + 3)"))
    return F.coalesce(F.regexp_extract(after, r"(?s)^[^/?#]*([^?#]*)", 1), F.lit(""))


def rules_frame(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    """Rules from (verdict, host, path) rows."""
    return spark.createDataFrame(rules, "verdict string, host string, path string")


def _prefix(digest: Column) -> Column:
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("bigint")


def judge(df: DataFrame, rules: DataFrame, default: str = "allow", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """id, host, path, rule (host and path of the winning rule, or null) and verdict for each row of ``df``."""
    ruled = rules.select(
        F.col("verdict").alias("_verdict"), F.translate(F.coalesce("host", F.lit("")), UPPER, LOWER).alias("_rhost"), F.coalesce("path", F.lit("")).alias("_rpath")
    ).groupBy("_rhost", "_rpath").agg(F.min("_verdict").alias("_verdict"))
    ruled = ruled.withColumn("_rdigest", F.sha2(F.concat_ws("\n", "_rhost", "_rpath"), 256)).withColumn("_short", _prefix(F.col("_rdigest")))
    # besides the strings a row has its digest, short prefix and verdict, and an entry of the hash table
    size, lengths = ruled.agg(F.coalesce(F.sum(F.octet_length("_rhost") + F.octet_length("_rpath") + 160), F.lit(0)), F.sort_array(F.collect_set(F.length("_rpath")))).first()
    lengths = lengths or [0]
    urls = df.select(F.col(f"`{id_col}`").alias("_id"), F.col(f"`{url_col}`").alias("_url"))
    # the result depends on id, host and path alone, so equal rows are judged once and counted
    base = urls.select("_id", host_of(F.col("_url")).alias("_host"), path_of(F.col("_url")).alias("_path")).groupBy("_id", "_host", "_path").agg(F.count(F.lit(1)).alias("_copies"))
    labels = F.split("_host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    wanted = F.array(*[F.lit(int(n)) for n in lengths])
    prefixes = F.transform(F.filter(wanted, lambda n: n <= F.length("_path")), lambda n: F.substring(F.col("_path"), F.lit(1), n))
    pairs = base.withColumn("_h", F.explode(F.array_distinct(F.concat(suffixes, F.array(F.lit("")))))).withColumn("_p", F.explode(prefixes))
    hashed = pairs.withColumn("_digest", F.sha2(F.concat_ws("\n", "_h", "_p"), 256)).withColumn("_short", _prefix(F.col("_digest")))
    side = F.broadcast(ruled) if size <= BROADCAST_BYTES else ruled
    hits = hashed.join(side, "_short").filter((F.col("_digest") == F.col("_rdigest")) & (F.col("_h") == F.col("_rhost")) & (F.col("_p") == F.col("_rpath")))
    text = F.concat("_rhost", "_rpath")
    hit = F.struct(F.length(text).alias("size"), F.length("_rhost").alias("host_size"), text.alias("rule"), F.col("_verdict").alias("verdict"))
    none = F.lit(None).cast("struct<size:int,host_size:int,rule:string,verdict:string>")
    both = base.select("_id", "_host", "_path", "_copies", none.alias("_hit")).unionByName(hits.select("_id", "_host", "_path", F.lit(None).cast("bigint").alias("_copies"), hit.alias("_hit")))
    best = both.groupBy("_id", "_host", "_path").agg(F.max("_copies").alias("_copies"), F.max("_hit").alias("_hit"))
    return best.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies")))).select(
        F.col("_id").alias(id_col), F.col("_host").alias("host"), F.col("_path").alias("path"), F.col("_hit.rule").alias("rule"), F.coalesce("_hit.verdict", F.lit(default)).alias("verdict")
    )
