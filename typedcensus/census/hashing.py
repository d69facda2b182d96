"""Hashes of shape codes.

The edge-mix hash sums base powers over the neighbour counts. Since it is linear
in the counts, it only depends on the label pairs of the edges: different shapes
with the same label pairs are equal under it. It serves as a bucket hash and is
never an identity. The sequence hash reads the sorted sequence in order and is
the compact key; hash_audit says how either does on a census.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Distinct primes, one for each label; fixed values.
BASES = (31, 37, 41, 43, 47, 53, 59, 61, 67, 71, 73, 79)
#: The largest prime below 2**31: products of two residues stay within 64 bits.
MODULUS = 2147483647
SEQUENCE_BASES = (1000003, 998244353)


def _numbers(code: Column) -> Column:
    """A text code as an array of (lab, counts)."""
    return F.transform(F.split(code, r"\|"), lambda n: F.struct(F.split(n, ":")[0].cast("bigint").alias("lab"), F.transform(F.split(F.split(n, ":")[1], ","), lambda x: x.cast("bigint")).alias("counts")))


def power_table(k: int, bases: tuple[int, ...] = BASES, modulus: int = MODULUS) -> list[list[int]]:
    """power_table[l][i]: base of label l+1 to the power i+1."""
    return [[pow(b, i, modulus) for i in range(1, k + 1)] for b in bases[:k]]


def edge_mix_hash(code: Column, k: int) -> Column:
    """The literal sum over nodes and labels of count times base power, modulo a prime."""
    table = F.lit(power_table(k)).cast("array<array<bigint>>")
    zero = F.lit(0).cast("bigint")

    def node(n: Column) -> Column:
        powers = F.element_at(table, n.lab.cast("int"))
        return F.aggregate(F.zip_with(n.counts, powers, lambda c, p: c * p), zero, lambda a, x: F.pmod(a + x, F.lit(MODULUS)))

    return F.aggregate(_numbers(code), zero, lambda a, n: F.pmod(a + node(n), F.lit(MODULUS)))


def edge_mix_step(h: int, lab_u: int, lab_w: int) -> int:
    """The hash after one more edge: each end's base to the power of the other's label is added."""
    return (h + pow(BASES[lab_u - 1], lab_w, MODULUS) + pow(BASES[lab_w - 1], lab_u, MODULUS)) % MODULUS


def sequence_hash(code: Column, lane: int = 0) -> Column:
    """A polynomial over the sorted sequence's numbers, each raised by one; its order matters."""
    flat = F.flatten(F.transform(_numbers(code), lambda n: F.concat(F.array(n.lab), n.counts)))
    return F.aggregate(flat, F.lit(0).cast("bigint"), lambda a, x: F.pmod(a * F.lit(SEQUENCE_BASES[lane]).cast("bigint") + x + 1, F.lit(MODULUS).cast("bigint")))


def node_mix(value: int) -> int:
    """A non-linear mix of one packed node sequence; the sum over nodes is a commutative hash whose update touches two nodes."""
    x = (value + 1) * 0x9E3779B1 % (1 << 61)
    return (x ^ (x >> 29)) * 0x85EBCA77 % MODULUS


def node_mix_hash(values: list[int]) -> int:
    return sum(map(node_mix, values)) % MODULUS


def node_mix_step(h: int, before: list[int], after: list[int]) -> int:
    return (h - sum(map(node_mix, before)) + sum(map(node_mix, after))) % MODULUS


def hash_audit(census: DataFrame, k: int) -> DataFrame:
    """For each hash: distinct codes, distinct hashes, most codes of one hash."""
    codes = census.select("code").distinct()
    kinds = F.explode(F.array(F.struct(F.lit("edge_mix").alias("hash"), edge_mix_hash(F.col("code"), k).alias("value")), F.struct(F.lit("sequence").alias("hash"), sequence_hash(F.col("code")).alias("value"))))
    by_value = codes.select("code", kinds.alias("h")).select("code", "h.*").groupBy("hash", "value").agg(F.count(F.lit(1)).alias("n"))
    return by_value.groupBy("hash").agg(F.sum("n").alias("n_codes"), F.count(F.lit(1)).alias("n_hashes"), F.max("n").alias("most_codes"))
