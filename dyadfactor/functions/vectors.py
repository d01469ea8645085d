"""Column expressions over array<double> vectors, a portable hash, and lifetime densities."""

from __future__ import annotations

import math

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

TINY = 1e-12
#: Fixed values of the portable integer hash: modulus, multipliers and increments.
P, MUL_A, MUL_B, MUL_SEED, ADD_0, ADD_1, ADD_2 = 2147483647, 48271, 69621, 16807, 12345, 1013904223, 826366247


def _col(x) -> Column:
    return x if isinstance(x, Column) else F.col(x)


def vec_dot(x, y) -> Column:
    return F.aggregate(F.zip_with(_col(x), _col(y), lambda a, b: a * b), F.lit(0.0), lambda s, t: s + t)


def vec_add(x, y) -> Column:
    return F.zip_with(_col(x), _col(y), lambda a, b: a + b)


def vec_mul(x, y) -> Column:
    return F.zip_with(_col(x), _col(y), lambda a, b: a * b)


def vec_div(x, y, eps: float = TINY) -> Column:
    return F.zip_with(_col(x), _col(y), lambda a, b: a / F.greatest(b, F.lit(eps)))


def vec_scale(x, s) -> Column:
    return F.transform(_col(x), lambda a: a * s)


def vec_norm(x) -> Column:
    return F.sqrt(F.aggregate(_col(x), F.lit(0.0), lambda s, a: s + a * a))


def vec_argmax(x) -> Column:
    """Position of the first largest component, from 0."""
    return (F.array_position(_col(x), F.array_max(_col(x))) - 1).cast("int")


def portable_unit(a, b, seed: int) -> Column:
    """A number in [0, 1) that any engine with 64-bit integers computes alike from two ids and a seed."""
    p = F.lit(P).cast("long")
    a, b = (_col(x).cast("long") for x in (a, b))
    x = (F.pmod(a, p) * MUL_A + F.pmod(b, p) * MUL_B + seed * MUL_SEED + ADD_0) % p
    x = (x * x + ADD_1) % p
    return ((x * x + ADD_2) % p).cast("double") / P


#: Coefficients of the Lanczos approximation (g = 7, nine terms).
LANCZOS = (0.99999999999980993, 676.5203681218851, -1259.1392167224028, 771.32342877765313, -176.61502916214059, 12.507343278686905, -0.13857109526572012, 9.9843695780195716e-6, 1.5056327351493116e-7)


def log_gamma(x) -> Column:
    """Logarithm of the gamma function for arguments above 0.5, which Spark lacks."""
    z = _col(x) - 1
    s = F.lit(LANCZOS[0])
    for i, c in enumerate(LANCZOS[1:], 1):
        s = s + c / (z + i)
    t = z + 7.5
    return 0.5 * math.log(2 * math.pi) + (z + 0.5) * F.log(t) - t + F.log(s)


def weibull_pdf(x, shape, scale) -> Column:
    """Density (shape/scale) x^(shape-1) exp(-x^shape/scale) for x >= 0."""
    x, g, b = _col(x), F.lit(float(shape)), F.lit(float(scale))
    return g / b * F.pow(x, g - 1) * F.exp(-F.pow(x, g) / b)


def weibull_mean(shape: Column | float, scale: Column | float) -> Column:
    g, b = (x if isinstance(x, Column) else F.lit(float(x)) for x in (shape, scale))
    return F.pow(b, 1 / g) * F.exp(log_gamma(1 + 1 / g))


def exponential_pdf(x, mean) -> Column:
    """The Weibull density of shape 1."""
    return weibull_pdf(x, 1.0, mean)


def register_functions(spark: SparkSession) -> None:
    """Vector functions for SQL text; each stays an expression that Catalyst sees."""
    for name, body in {
        "vec_dot(x array<double>, y array<double>) returns double": "aggregate(zip_with(x, y, (a, b) -> a * b), 0d, (s, t) -> s + t)",
        "vec_norm(x array<double>) returns double": "sqrt(aggregate(x, 0d, (s, a) -> s + a * a))",
        "vec_argmax(x array<double>) returns int": "cast(array_position(x, array_max(x)) - 1 as int)",
    }.items():
        spark.sql(f"create or replace temporary function {name} return {body}")
    spark.udtf.register("words_of", words_of())


def vec_sum():
    """Grouped aggregate that adds vectors of any length; an ablation against ``kernels.vector_sums``."""
    from typing import Any

    import pandas as pd

    def add(rows):
        import numpy as np

        return np.sum(np.stack(rows.to_numpy()), axis=0).tolist()

    add.__annotations__ = {"rows": pd.Series, "return": Any}
    return F.pandas_udf(add, "array<double>")


def words_of():
    """Table function for SQL: the plain lower-case words of a text, one row each."""

    class Words:
        def eval(self, text: str):
            import re

            for w in re.findall("[a-z]+", (text or "").lower()):
                yield (w,)

    return F.udtf(Words, returnType="word string")
