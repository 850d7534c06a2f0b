"""Vector arithmetic on array columns, inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def vec_dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def vec_norm(a: Column) -> Column:
    return F.sqrt(vec_dot(a, a))


def vec_cosine(a: Column, b: Column) -> Column:
    """Null where a vector has no length."""
    n = vec_norm(a) * vec_norm(b)
    return F.when(n > 0, vec_dot(a, b) / n)


def vec_euclid(a: Column, b: Column) -> Column:
    d = F.zip_with(a, b, lambda x, y: x.cast("double") - y.cast("double"))
    return F.sqrt(F.aggregate(d, F.lit(0.0), lambda s, x: s + x * x))


def vec_normalise(a: Column) -> Column:
    n = vec_norm(a)
    return F.when(n > 0, F.transform(a, lambda x: x.cast("double") / n))


def mahalanobis3(x: Column, y: Column, z: Column, cov: dict[str, Column], ridge: float = 1e-9) -> Column:
    """Length of (x, y, z) under the inverse of a symmetric 3 x 3 matrix given by its six entries.

    A share of the trace is added to the diagonal only if the determinant shows the matrix to be
    near singular.
    """

    def length2(e: Column) -> Column:
        a, b, c = cov["xx"] + e, cov["yy"] + e, cov["zz"] + e
        d, f, g = cov["xy"], cov["xz"], cov["yz"]
        det = a * (b * c - g * g) - d * (d * c - g * f) + f * (d * g - b * f)
        quad = (
            x * x * (b * c - g * g) + y * y * (a * c - f * f) + z * z * (a * b - d * d)
            + 2 * (x * y * (f * g - d * c) + x * z * (d * g - b * f) + y * z * (d * f - a * g))
        )
        return F.when(F.abs(det) > 0, quad / det)

    third = (cov["xx"] + cov["yy"] + cov["zz"]) / 3
    det0 = (
        cov["xx"] * (cov["yy"] * cov["zz"] - cov["yz"] * cov["yz"]) - cov["xy"] * (cov["xy"] * cov["zz"] - cov["yz"] * cov["xz"])
        + cov["xz"] * (cov["xy"] * cov["yz"] - cov["yy"] * cov["xz"])
    )
    sound = F.abs(det0) > 1e-12 * third * third * third
    return F.sqrt(F.when(sound, length2(F.lit(0.0))).otherwise(length2(ridge * third)))
