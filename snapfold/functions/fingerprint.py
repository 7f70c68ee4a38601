"""Fingerprints of chunks and what is read from their digits."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def fingerprint(data: Column) -> Column:
    """SHA-1 of the bytes, as 40 hex digits."""
    return F.sha1(data.cast("binary"))


def digits(fp: Column, first: int, n: int = 8) -> Column:
    """n hex digits of a fingerprint from digit `first` on (from 1), as a number."""
    return F.conv(F.substring(fp, first, n), 16, 10).cast("bigint")


def home_machine(fp: Column, p: int) -> Column:
    """The machine that holds a fingerprint's part of the index: an even split of the digest space."""
    return (digits(fp, 1) % p).cast("int")


def local_slot(fp: Column, q: int) -> Column:
    """The part of that machine's index: from other digits than the machine, so that parts stay even."""
    return (digits(fp, 9) % q).cast("int")


def sweep_phase(fp: Column, p: int) -> Column:
    return (digits(fp, 17) % p).cast("int")


def bloom_bits(fp: Column, z: int | Column, j: int) -> Column:
    """The j positions of a fingerprint in a vector of z bits, by double hashing of the digest's own digits."""
    size = z if isinstance(z, Column) else F.lit(z)
    h1, h2 = digits(fp, 1), digits(fp, 9)
    return F.array(*[(h1 + h2 * i) % size for i in range(j)])
