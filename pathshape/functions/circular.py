"""Column builders for angles and vectors of angles."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PI = math.pi


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def wrap(a: Column | str) -> Column:
    """An angle in (-pi, pi]; both ends of the circle are pi."""
    a = col(a)
    out = a - 2 * PI * F.ceil((a - PI) / (2 * PI))
    return F.when(out <= -PI, F.lit(PI)).otherwise(out)


def heading(dy: Column | str, dx: Column | str) -> Column:
    """Direction of a step; null where it has none, since ``atan2(0, 0)`` would say 0."""
    dy, dx = col(dy), col(dx)
    out = F.atan2(dy + F.lit(0.0), dx + F.lit(0.0))
    return F.when((dy == 0) & (dx == 0), F.lit(None)).when(out <= -PI, F.lit(PI)).otherwise(out)


def chord(a: Column | str, b: Column | str) -> Column:
    """Length of the chord between two angles on the unit circle."""
    return F.abs(2 * F.sin((col(a) - col(b)) / 2))


def angle_gap(a: Column | str, b: Column | str) -> Column:
    """Half the squared chord, ``1 - cos``."""
    return 1 - F.cos(col(a) - col(b))


def shape_distance(u: Column | str, v: Column | str) -> Column:
    """Sum of the gaps of two vectors of angles."""
    return F.aggregate(F.zip_with(col(u), col(v), angle_gap), F.lit(0.0), lambda s, g: s + g)


def unit_vector(omega: Column | str) -> Column:
    """All cosines, then all sines."""
    return F.concat(F.transform(col(omega), F.cos), F.transform(col(omega), F.sin))


def angle_differences(omega: Column | str) -> Column:
    """Wrapped differences of neighbours, one fewer than angles: rotation drops out."""
    omega = col(omega)
    n = F.greatest(F.size(omega) - 1, F.lit(0))
    return F.zip_with(F.slice(omega, 1, n), F.slice(omega, 2, n), lambda a, b: wrap(b - a))


def circ_mean(a: Column | str, weight: Column | None = None) -> Column:
    """Aggregate: direction of the summed unit vectors, null if they cancel."""
    a = col(a)
    w = F.lit(1.0) if weight is None else weight
    return heading(F.sum(w * F.sin(a)), F.sum(w * F.cos(a)))


def resultant(a: Column | str, weight: Column | None = None) -> Column:
    """Aggregate: length of the mean unit vector, from the same sums as the mean."""
    a = col(a)
    w = F.lit(1.0) if weight is None else weight
    return F.sqrt(F.pow(F.sum(w * F.sin(a)), 2) + F.pow(F.sum(w * F.cos(a)), 2)) / F.sum(w)


def circ_mean_of_array(omega: Column | str) -> Column:
    total = lambda f: F.aggregate(F.transform(col(omega), f), F.lit(0.0), lambda s, x: s + x)
    return heading(total(F.sin), total(F.cos))


def circ_mean_vector(shapes: DataFrame, by: str, omega: str = "omega", weight: str | None = None) -> DataFrame:
    """``by, pos, mu, resultant, n``: coordinatewise circular means, partial sums first."""
    rows = shapes.select(by, *( [weight] if weight else []), F.posexplode(omega).alias("pos", "a"))
    w = F.col(weight) if weight else None
    return rows.groupBy(by, "pos").agg(circ_mean("a", w).alias("mu"), resultant("a", w).alias("resultant"), F.count("*").alias("n"))


def euclid2(u: Column | str, v: Column | str) -> Column:
    """Squared Euclidean distance of two arrays."""
    return F.aggregate(F.zip_with(col(u), col(v), lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x)


def rounded(c: Column | str, digits: int = 6) -> Column:
    """Rounded, without a negative zero."""
    return F.round(col(c), digits) + F.lit(0.0)


#: Modulus and multipliers of ``portable_uniform``. Fixed values, the same in its SQL form.
MODULUS, STEP_KEY, STEP_SALT, STEP_A, STEP_B = 2147483647, 48271, 40692, 69621, 16807


def portable_uniform(key: Column | str, salt: int) -> Column:
    """A number in [0, 1) from an integer key, by integer arithmetic that every SQL engine repeats."""
    key = col(key).cast("long")
    one = F.pmod(F.pmod(key, F.lit(MODULUS)) * STEP_KEY + F.lit(salt * STEP_SALT + 1), F.lit(MODULUS))
    # the square lets salts differ by more than a shift
    two = F.pmod(F.pmod(one * one, F.lit(MODULUS)) + one * STEP_A + 12345, F.lit(MODULUS))
    return F.pmod(two * STEP_B, F.lit(MODULUS)) / F.lit(float(MODULUS))


def portable_uniform_sql(key: str, salt: int) -> str:
    one = f"(((({key}) % {MODULUS}) * {STEP_KEY} + {salt * STEP_SALT + 1}) % {MODULUS})"
    two = f"(({one} * {one} % {MODULUS} + {one} * {STEP_A} + 12345) % {MODULUS})"
    return f"({two} * {STEP_B} % {MODULUS}) / CAST({MODULUS} AS DOUBLE)"


def gaussian_from_uniform(u: Column, v: Column) -> Column:
    """A standard normal number from two uniform ones."""
    return F.sqrt(-2 * F.ln(F.greatest(u, F.lit(1e-12)))) * F.cos(2 * PI * v)


def log_i0(kappa: Column | str, terms: int = 80) -> Column:
    """Logarithm of the modified Bessel function of order 0.

    Its power series up to 30, the asymptotic series beyond.
    """
    k = col(kappa)
    q = k * k / 4
    start = F.struct(F.lit(1.0).alias("t"), F.lit(1.0).alias("s"))

    def step(a: Column, j: Column) -> Column:
        t = a["t"] * q / (j * j)
        return F.struct(t.alias("t"), (a["s"] + t).alias("s"))

    series = F.ln(F.aggregate(F.sequence(F.lit(1), F.lit(terms)), start, step, lambda a: a["s"]))
    e = 1 / (8 * k)
    tail = 1 + e + 4.5 * e * e + 37.5 * e * e * e + 459.375 * e * e * e * e
    return F.when(k <= 30, series).otherwise(k - 0.5 * F.ln(2 * PI * k) + F.ln(tail))
