"""Approximate join of strings by character q-grams, with exact verification."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import qgrams
from ..storage import store
from .join import tokens


def qgram_bags(df: DataFrame, q: int) -> DataFrame:
    """(tid, gram, cnt, n) of rows (id, s): padded q-grams of each string, n being its length."""
    one = df.select(F.col("id").alias("tid"), F.char_length("s").alias("n"), F.explode(qgrams(F.col("s"), q)).alias("gram"))
    return one.groupBy("tid", "n", "gram").agg(F.count("*").alias("cnt")).select("tid", "gram", "cnt", "n")


def qgram_join(a: DataFrame, b: DataFrame, q: int = 2, tau: int = 2) -> DataFrame:
    """(lid, rid, dist) of rows (id, s), ids being unique, within edit distance ``tau``.

    An edit touches at most q of a string's padded grams. So strings within tau share one of their tau * q + 1 rarest
    grams, and their lengths differ by no more than tau. Strings so short that none need be shared meet by length.
    """
    a, b = store(a.select("id", "s")), store(b.select("id", "s"))
    left, right = store(qgram_bags(a, q)), store(qgram_bags(b, q))
    df = left.select("gram").unionAll(right.select("gram")).groupBy("gram").agg(F.count("*").alias("df"))
    x, y = (tokens(t, df, tau * q + 1).select(F.col("tid").alias(i), "gram", "k", F.col("n").alias(n)) for t, i, n in ((left, "lid", "ln"), (right, "rid", "rn")))
    met = x.join(y, ["gram", "k"]).where(F.abs(F.col("ln") - F.col("rn")) <= tau).select("lid", "rid").distinct()
    l_strings, r_strings = a.select(F.col("id").alias("lid"), F.col("s").alias("ls")), b.select(F.col("id").alias("rid"), F.col("s").alias("rs"))
    long = met.join(l_strings, "lid").join(r_strings, "rid")
    size = tau * q - q + 1
    need = F.greatest(F.char_length("ls"), F.char_length("rs")) + q - 1 - tau * q
    short_l = l_strings.where(F.char_length("ls") <= size).withColumn("n", F.explode(F.sequence(F.greatest(F.char_length("ls") - tau, F.lit(0)), F.char_length("ls") + tau)))
    short = short_l.join(r_strings.where(F.char_length("rs") <= size).withColumn("n", F.char_length("rs")), "n").where(need <= 0)
    both = long.where(need > 0).select("lid", "rid", "ls", "rs").unionByName(short.select("lid", "rid", "ls", "rs"))
    near = both.select("lid", "rid", F.levenshtein("ls", "rs", tau).cast("long").alias("dist"))
    return near.where(F.col("dist") >= 0)  # -1 stands for more than tau
