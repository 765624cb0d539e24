"""Exact token counts from one histogram of encoded lengths.

Documents are encoded where they are and reduced to (length, documents) before
anything is shuffled, so the table has at most as many rows as there are
different lengths. Sums over all longer documents turn it into the answers for
every context limit: totals, quantiles, and tokens left when texts are cut.

Sums run over ranges of lengths first, then within a range, so no task holds the
whole table. Defined results: a null or empty text has 0 tokens; repeated rows
count each; an empty table gives an empty table of answers; columns other than
the text are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .byte_bpe import Vocabulary, token_counts
from .common import materialise

#: Lengths in a range of the two-level sums.
RANGE = 1024


def length_histogram(docs: DataFrame, vocabulary: Vocabulary, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(n_tokens, n_docs) of each length that occurs."""
    return token_counts(docs, vocabulary, id_col, text_col).groupBy("n_tokens").agg(F.count("*").alias("n_docs"))


def context_table(histogram: DataFrame) -> DataFrame:
    """For each length L that occurs: n_docs of it, docs_at_least and tokens_at_least L, truncated_tokens (all texts cut to L), share_at_most (documents of up to L tokens, of all)."""
    h = materialise(histogram.select("n_tokens", "n_docs", (F.col("n_tokens") * F.col("n_docs")).alias("tokens"), F.floor(F.col("n_tokens") / RANGE).alias("part")), "length-histogram")
    after, everything = W.orderBy(F.col("part").desc()).rowsBetween(W.unboundedPreceding, -1), W.partitionBy()
    parts = h.groupBy("part").agg(F.sum("n_docs").alias("d"), F.sum("tokens").alias("t"))
    parts = parts.select(
        F.col("part").alias("of"), *(F.coalesce(F.sum(c).over(after), F.lit(0)).alias(f"{c}_after") for c in "dt"), *(F.sum(c).over(everything).alias(f"{c}_all") for c in "dt")
    )
    inner = W.partitionBy("part").orderBy(F.col("n_tokens").desc()).rowsBetween(W.unboundedPreceding, 0)
    rows = h.withColumn("docs_at_least", F.sum("n_docs").over(inner)).withColumn("tokens_at_least", F.sum("tokens").over(inner)).join(F.broadcast(parts), F.col("part") == F.col("of"))
    docs, tokens = F.col("docs_at_least") + F.col("d_after"), F.col("tokens_at_least") + F.col("t_after")
    return rows.select(
        "n_tokens", "n_docs", docs.alias("docs_at_least"), tokens.alias("tokens_at_least"),
        (F.col("t_all") - tokens + F.col("n_tokens") * docs).alias("truncated_tokens"),
        ((F.col("d_all") - docs + F.col("n_docs")) / F.col("d_all")).alias("share_at_most"),
    )


def answers(table: DataFrame, limits: list[int]) -> DataFrame:
    """(context, docs_over, truncated_tokens, total_tokens) for any context limits, occurring or not, looked up in ``context_table``: the row of the least length above a limit has the sums of all longer documents."""
    total = table.agg(F.max("tokens_at_least").alias("total_tokens"))  # one row
    asked = F.explode(F.array(*(F.lit(int(x)).cast("long") for x in limits)))  # the limits asked for are a handful
    over = table.withColumn("context", asked).where(F.col("n_tokens") > F.col("context")).groupBy("context").agg(F.min_by(F.struct("docs_at_least", "tokens_at_least"), "n_tokens").alias("next"))
    wanted = table.sparkSession.createDataFrame([(int(x),) for x in limits], "context long")
    docs, tokens = F.coalesce("next.docs_at_least", F.lit(0)), F.coalesce("next.tokens_at_least", F.lit(0))
    rows = wanted.join(F.broadcast(over), "context", "left").join(F.broadcast(total), F.lit(True)).where("total_tokens is not null")
    return rows.select("context", docs.alias("docs_over"), (F.col("total_tokens") - tokens + F.col("context") * docs).alias("truncated_tokens"), "total_tokens")


def quantile(table: DataFrame, share: float) -> int | None:
    """The least length such that at least this share of documents has up to it."""
    return table.where(F.col("share_at_most") >= share).agg(F.min("n_tokens")).first()[0]
