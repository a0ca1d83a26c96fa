"""Selection laws, exponents and cost models, as column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def srp_collision(cos: Column) -> Column:
    """Chance that one random hyperplane puts both vectors on a side."""
    return F.lit(1.0) - F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), cos))) / F.lit(math.pi)


def prob_union(p: Column, k: Column, tables: Column) -> Column:
    """Found in at least one of the tables."""
    return F.lit(1.0) - F.pow(F.lit(1.0) - F.pow(p, k), tables)


def prob_vanilla_printed(p: Column, k: Column, tables: Column, probed: Column) -> Column:
    """One hit pattern: found in all probed tables and in none of the rest."""
    q = F.pow(p, k)
    return F.pow(q, probed) * F.pow(F.lit(1.0) - q, tables - probed)


def prob_vanilla_probed(p: Column, k: Column, probed: Column) -> Column:
    """Found in at least one of the probed tables: what sampling draws from."""
    return F.lit(1.0) - F.pow(F.lit(1.0) - F.pow(p, k), probed)


def prob_threshold(p: Column, k: Column, tables: int, least: Column) -> Column:
    """Found in ``least`` tables or more: an upper binomial tail."""
    q = F.pow(p, k)
    terms = [F.when(F.lit(i) >= least, F.lit(float(math.comb(tables, i))) * F.pow(q, F.lit(i)) * F.pow(F.lit(1.0) - q, F.lit(tables - i))).otherwise(F.lit(0.0)) for i in range(tables + 1)]
    return sum(terms[1:], terms[0])


def exponent(p1: Column, p2: Column) -> Column:
    return F.log(p1) / F.log(p2)


def suggested_k(n: Column, p2: Column) -> Column:
    return F.ceil(F.log(n) / F.log(F.lit(1.0) / p2) - F.lit(1e-9))


def suggested_tables(n: Column, p1: Column, p2: Column) -> Column:
    return F.ceil(F.pow(n, exponent(p1, p2)) - F.lit(1e-9))
