"""Shorter forms of a series with lower-bounding distances: piecewise means, envelopes, Haar prefixes, words."""

from __future__ import annotations

import math
from statistics import NormalDist

from pyspark.sql import Column
from pyspark.sql import functions as F


def _weights(width: int, segments: int) -> list[list[tuple[int, float]]]:
    """Positions and weights of equal segments; a position on a border counts for both by its share."""
    out, size = [], width / segments
    for s in range(segments):
        a, b = s * size, (s + 1) * size
        out.append([(t, w) for t in range(int(a), min(width, math.ceil(b - 1e-12))) if (w := min(b, t + 1) - max(a, t)) > 1e-12])
    return out


def paa(values: Column, width: int, segments: int) -> Column:
    """Means of equal segments."""
    size = width / segments
    if width % segments == 0:
        n = width // segments
        return _let(values, lambda x: F.transform(F.sequence(F.lit(0), F.lit(segments - 1)), lambda s: F.aggregate(F.slice(x, s * n + 1, F.lit(n)), F.lit(0.0), lambda a, v: a + v) / n))
    return _let(values, lambda x: F.array(*[sum((F.element_at(x, t + 1) * w for t, w in seg), F.lit(0.0)) / size for seg in _weights(width, segments)]))


def paa_envelope(up: Column, lo: Column, width: int, segments: int) -> tuple[Column, Column]:
    """Largest upper and smallest lower value of each segment: still a bound of the raw values."""
    spans = [(seg[0][0] + 1, len(seg)) for seg in _weights(width, segments)]
    return F.array(*[F.array_max(F.slice(up, a, n)) for a, n in spans]), F.array(*[F.array_min(F.slice(lo, a, n)) for a, n in spans])


def haar(values: Column, width: int, keep: int) -> Column:
    """First ``keep`` coefficients of the orthonormal Haar transform, zero-padded to a power of two. The Euclidean
    distance of two prefixes never exceeds that of the series.

    A coefficient is a difference of two sums of neighbours, so each of the few that are kept is read off the series
    directly; levels below the prefix are never built."""
    size = 1 << max(0, (width - 1).bit_length())

    def part(first: int, last: int) -> Column:
        return F.aggregate(F.slice(values, first + 1, min(last, width) - first), F.lit(0.0), lambda s, v: s + v) if first < width else F.lit(0.0)

    out, span = [part(0, size) / math.sqrt(size)], size
    while len(out) < keep and span > 1:
        half = span // 2
        out += [(part(s, s + half) - part(s + half, s + span)) / math.sqrt(span) for s in range(0, size, span)]
        span = half
    return F.array(*out[:keep])


def breakpoints(letters: int) -> list[float]:
    """Cuts of the standard normal into equally likely parts."""
    return [NormalDist().inv_cdf(i / letters) for i in range(1, letters)]


def _let(value: Column, use) -> Column:
    """``use`` of a value that is computed once: lambdas see it as their variable instead of a copied expression."""
    return F.element_at(F.transform(F.array(value), lambda v: use(v)), 1)


def standardised(values: Column, width: int) -> Column:
    """Mean 0 and deviation 1; a constant series becomes zeros. The deviation is kept up value by value, as the SQL's engine
    does: a segment as high as the whole series has a mean of zero but for rounding, and its sign makes a letter."""

    def scaled(p):
        return F.transform(p["v"], lambda v: F.when(p["d"] > 1e-12, (v - p["m"]) / p["d"]).otherwise(F.lit(0.0)))

    def with_deviation(p):
        def step(a, v):
            n = a["n"] + 1
            m = a["m"] + (v - a["m"]) / n
            return F.struct(n.alias("n"), m.alias("m"), (a["s"] + (v - m) * (v - a["m"])).alias("s"))

        none = F.struct(F.lit(0.0).alias("n"), F.lit(0.0).alias("m"), F.lit(0.0).alias("s"))
        spread = F.aggregate(p["v"], none, step, lambda a: F.sqrt(a["s"] / width))
        return _let(F.struct(p["v"].alias("v"), p["m"].alias("m"), spread.alias("d")), scaled)

    mean = F.aggregate(values, F.lit(0.0), lambda a, v: a + v) / width
    return _let(F.struct(values.alias("v"), mean.alias("m")), with_deviation)


def sax(means: Column, letters: int) -> Column:
    """Word of segment means against the breakpoints."""
    cuts = breakpoints(letters)

    def letter(v):
        out = F.lit(chr(97 + letters - 1))
        for i in range(len(cuts) - 1, -1, -1):
            out = F.when(v < cuts[i], chr(97 + i)).otherwise(out)
        return out

    return F.array_join(F.transform(means, letter), "")


def sax_mindist(a: Column, b: Column, width: int, segments: int, letters: int) -> Column:
    """Lower bound on the distance of two standardised series from their words."""
    cuts = F.array(*[F.lit(c) for c in breakpoints(letters)])

    def gap(i):
        p = F.ascii(F.substring(a, i, F.lit(1))) - 97
        q = F.ascii(F.substring(b, i, F.lit(1))) - 97
        hi, lo = F.greatest(p, q), F.least(p, q)
        d = F.when(hi - lo <= 1, F.lit(0.0)).otherwise(F.element_at(cuts, F.greatest(hi, F.lit(1))) - F.element_at(cuts, lo + 1))
        return d * d

    total = F.aggregate(F.transform(F.sequence(F.lit(1), F.lit(segments)), gap), F.lit(0.0), lambda s, v: s + v)
    return F.sqrt(F.lit(width / segments) * total)
