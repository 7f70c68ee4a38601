"""Closed-form models: memory, rounds, leakage, repair, extrapolation. All return Columns, so they run inside plans."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def col(x: float | int | str | Column) -> Column:
    return x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(float(x))


def index_base(d, v, r, p) -> Column:
    """Index entries' bytes per machine if all dirty data of all VMs were looked up at once."""
    return col(d) * col(v) / (col(r) * col(p))


def memory_parts(d, v, r, p, k, q, b, mu) -> tuple[Column, Column, Column]:
    """Requests of one slot in one round, one index slot, message buffers of one round."""
    base = index_base(d, v, r, p)
    return base / (col(k) * col(q)), base * col(b) * col(mu) / col(q), base / col(k)


def memory(d, v, r, p, k, q, b, mu) -> Column:
    one, two, three = memory_parts(d, v, r, p, k, q, b, mu)
    return one + two + three


def least_rounds(budget, d, v, r, p, q, b, mu) -> Column:
    """Smallest number of rounds whose memory is within the budget; null if the index slot alone is beyond it."""
    base = index_base(d, v, r, p)
    room = col(budget) - base * col(b) * col(mu) / col(q)
    return F.when(room > 0, F.greatest(F.lit(1), F.ceil(base * (1 / col(q) + 1) / room)).cast("int"))


def false_rate(z, j, total) -> Column:
    """Share of dead chunks that a merged vector of z bits takes for used, after `total` references with j hashes each."""
    return F.pow(1 - F.pow(1 - 1 / col(z), col(j) * col(total)), col(j))


def references_of(u, du, h) -> Column:
    return col(u) + (col(h) - 1) * col(du)


def deletions_until(tau, eps, u, du, h) -> Column:
    return col(tau) / col(eps) * references_of(u, du, h) / col(du)


def estimated_leak(n, eps, u, du, h) -> Column:
    return col(n) * col(eps) * col(du) / references_of(u, du, h)


def bloom_size(capacity, eps) -> tuple[Column, Column]:
    """Bits and hashes of a filter for so many items at a false rate eps."""
    z = F.ceil(-col(capacity) * F.ln(col(eps)) / F.pow(F.ln(F.lit(2.0)), F.lit(2.0)))
    return z.cast("bigint"), F.greatest(F.lit(1), F.round(z / col(capacity) * F.ln(F.lit(2.0)))).cast("int")


def cpu_share(read_mb_s, core_mb_s) -> Column:
    """Share of one core that chunking and fingerprinting take at a read rate; comparing fingerprints is small beside it."""
    return col(read_mb_s) / col(core_mb_s)
