"""How much the silos' value sets overlap: the term that makes local errors add up to the global one."""

from __future__ import annotations

import secrets
from itertools import combinations
from math import comb

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from silofd.session import materialised
from silofd.sources.silos import SiloedRelation

from .partitions import fill, histograms, keyed, level_presence, local_errors, local_rows, values_of

MAX_INTERSECTION_SILOS = 16


def contribution(k: int) -> int:
    """What a value held by k silos adds: the alternating sum of its k-choose-i intersections, i from 2; equals k - 1 for k >= 1."""
    return sum((-1) ** i * comb(k, i) for i in range(2, k + 1))


def contribution_table(spark: SparkSession, m: int) -> DataFrame:
    """occurrences, contribution for up to m silos: m rows, built once."""
    return spark.createDataFrame([(k, contribution(k)) for k in range(1, m + 1)], "occurrences long, contribution long")


def n_intersections(m: int) -> int:
    return 2**m - m - 1


def occurrences(tokens: DataFrame) -> DataFrame:
    """mask, occurrences, n: over a long table of (mask, token), one row per silo that holds the token."""
    seen = tokens.groupBy("mask", "token").agg(F.count(F.lit(1)).alias("occurrences"))
    return seen.groupBy("mask", "occurrences").agg(F.count(F.lit(1)).alias("n"))


def overlap_linear(tokens: DataFrame, m: int) -> DataFrame:
    """mask, overlap: one count per token, then a lookup of at most m contributions. The histogram and the table are tiny."""
    table = contribution_table(tokens.sparkSession, m)
    joined = occurrences(tokens).join(F.broadcast(table), "occurrences")
    return joined.groupBy("mask").agg(F.sum(F.col("n") * F.col("contribution")).alias("overlap"))


def overlap_closed(tokens: DataFrame) -> DataFrame:
    """mask, overlap as tokens minus distinct tokens."""
    return tokens.groupBy("mask").agg((F.count(F.lit(1)) - F.count_distinct("token")).alias("overlap"))


def overlap_of_sets(sets: DataFrame, m: int) -> DataFrame:
    """The linear counter over any sets (set_id, elem); repeats inside a set count once."""
    return overlap_linear(sets.select(F.lit(0).alias("mask"), "set_id", F.col("elem").alias("token")).distinct(), m).select("overlap")


def silo_tokens(relation: SiloedRelation, masks: list[int], key: bytes | None = None) -> DataFrame:
    """silo, mask, token: keyed hashes of each silo's distinct values, the symmetric-key work of a set-intersection protocol."""
    salt = F.lit(bytearray(key or secrets.token_bytes(16)))
    token = F.unhex(F.sha2(F.concat(salt, F.col("mask").cast("string").cast("binary"), F.col("value")), 256))
    return materialised(values_of(relation, masks).select("silo", "mask", token.alias("token")), "silo-tokens")


def intersections(relation: SiloedRelation, masks: list[int], key: bytes | None = None) -> DataFrame:
    """mask, parties (bitmap), size: every intersection of two or more silos, 2^m - m - 1 per attribute set, each taken on
    token sets: the elements of a k-way intersection meet one more silo's set to give a (k+1)-way one. Exponential by nature, so
    refused beyond ``MAX_INTERSECTION_SILOS`` silos."""
    m = relation.m
    if m > MAX_INTERSECTION_SILOS:
        raise ValueError(f"{m} silos have {n_intersections(m)} intersections; {MAX_INTERSECTION_SILOS} silos are the most")
    spark, tokens = relation.spark, silo_tokens(relation, masks, key)
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("silo"))
    held, found = tokens.select("mask", "token", bit.alias("parties"), F.col("silo").alias("top")), None
    for _ in range(2, m + 1):
        met = held.join(tokens, ["mask", "token"]).where("silo > top")
        held = materialised(met.select("mask", "token", F.col("parties").bitwiseOR(bit).alias("parties"), F.col("silo").alias("top")), "intersections")
        sizes = held.groupBy("mask", "parties").agg(F.count(F.lit(1)).alias("size"))
        found = sizes if found is None else found.unionByName(sizes)
    subsets = [(a, sum(1 << i for i in c)) for a in masks for k in range(2, m + 1) for c in combinations(range(m), k)]
    every = spark.createDataFrame(subsets, "mask long, parties long")
    if found is None:
        return every.withColumn("size", F.lit(0).cast("long"))
    return every.join(found, ["mask", "parties"], "left").select("mask", "parties", F.coalesce("size", F.lit(0).cast("long")).alias("size"))


def _sign(parties: Column) -> Column:
    return F.when(F.bit_count(parties) % 2 == 0, F.lit(1)).otherwise(F.lit(-1))


def overlap_naive(relation: SiloedRelation, masks: list[int]) -> DataFrame:
    """mask, overlap by inclusion and exclusion over all intersections."""
    summed = intersections(relation, masks).groupBy("mask").agg(F.sum(_sign(F.col("parties")) * F.col("size")).alias("overlap"))
    every = relation.spark.createDataFrame([(m,) for m in masks], "mask long")
    return every.join(summed, "mask", "left").select("mask", F.coalesce("overlap", F.lit(0).cast("long")).alias("overlap"))


def union_classes_incl_excl(relation: SiloedRelation, masks: list[int]) -> DataFrame:
    """mask, n_classes of the union: single sizes minus the overlap."""
    single = local_errors(relation, masks).groupBy("mask").agg(F.sum("n_classes").alias("singles"))
    return single.join(overlap_naive(relation, masks), "mask").select("mask", (F.col("singles") - F.col("overlap")).alias("n_classes"))


def overlap_from_presence(presence: DataFrame) -> DataFrame:
    """mask, overlap from ``level_presence``: the plaintext path, with no token column at all."""
    return presence.groupBy("mask").agg(F.sum(F.col("n") * (F.bit_count("present") - 1)).alias("overlap"))


def global_error(relation: SiloedRelation, masks: list[int]) -> DataFrame:
    """mask, local_err (sum over silos), overlap, err: local errors and overlap add up to the error of the multiset union. The driver
    holds the histograms of silo bitmaps (sets x bitmaps)."""
    rows, known, found = sum(local_rows(relation).values()), {}, []
    by_key = keyed(relation, rows, lambda new, measure: histograms(relation, new, measure, "present"))
    fill(known, masks, lambda new: histograms(relation, new, level_presence, "present"), rows, by_key)
    for m in masks:
        local = rows - sum(n * present.bit_count() for present, n in known[m].items())
        overlap = sum(n * contribution(present.bit_count()) for present, n in known[m].items())
        found.append((m, local, overlap, local + overlap))
    return relation.spark.createDataFrame(found, "mask long, local_err long, overlap long, err long")
