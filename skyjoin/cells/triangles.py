"""A recursive triangular mesh: the octahedron's faces, each triangle split in four by the middles of its sides."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import Cells

#: Radians by which covers are widened against rounding.
EPS = 1e-11
#: Corners of the octahedron, and of each root triangle (numbers 8 to 15: four of the south, four of the
#: north), in the published order.
CORNERS = ((0, 0, 1), (1, 0, 0), (0, 1, 0), (-1, 0, 0), (0, -1, 0), (0, 0, -1))
ROOTS = ((1, 5, 2), (2, 5, 3), (3, 5, 4), (4, 5, 1), (1, 0, 4), (4, 0, 3), (3, 0, 2), (2, 0, 1))


def _vector(x: Column, y: Column, z: Column) -> Column:
    return F.struct(x.alias("x"), y.alias("y"), z.alias("z"))


def _dot(a: Column, b: Column) -> Column:
    return a["x"] * b["x"] + a["y"] * b["y"] + a["z"] * b["z"]


def _volume(a: Column, b: Column, p: Column) -> Column:
    """Positive if p is to the left of the arc from a to b."""
    return (a["y"] * b["z"] - a["z"] * b["y"]) * p["x"] + (a["z"] * b["x"] - a["x"] * b["z"]) * p["y"] + (a["x"] * b["y"] - a["y"] * b["x"]) * p["z"]


def _let(value: Column, use) -> Column:
    """use(value), the value computed once."""
    return F.transform(F.array(value), use)[0]


def _unit(v: Column) -> Column:
    return _let(v, lambda w: _let(F.sqrt(_dot(w, w)), lambda r: _vector(w["x"] / r, w["y"] / r, w["z"] / r)))


def _middle(*corners: Column) -> Column:
    return _unit(_vector(*(sum((c[k] for c in corners[1:]), start=corners[0][k]) for k in "xyz")))


def _triangle(sid: Column, a: Column, b: Column, c: Column) -> Column:
    return F.struct(sid.alias("sid"), a.alias("a"), b.alias("b"), c.alias("c"))


def _split(t: Column, use) -> Column:
    """use of the four children of a triangle, in the order of their numbers; the last is the one in the middle."""
    sides = F.struct(_middle(t["b"], t["c"]).alias("u"), _middle(t["a"], t["c"]).alias("v"), _middle(t["a"], t["b"]).alias("w"))

    def four(m: Column) -> Column:
        u, v, w, n = m["u"], m["v"], m["w"], t["sid"] * 4
        return use(u, v, w, [_triangle(n, t["a"], w, v), _triangle(n + 1, t["b"], u, w), _triangle(n + 2, t["c"], v, u), _triangle(n + 3, u, v, w)])

    return _let(sides, four)


def _point(ra: Column, dec: Column) -> Column:
    a, d = F.radians(ra), F.radians(dec)
    return _vector(F.cos(d) * F.cos(a), F.cos(d) * F.sin(a), F.sin(d))


def _root(i: int) -> Column:
    corners = (_vector(*(F.lit(float(x)) for x in CORNERS[k])) for k in ROOTS[i])
    return _triangle(F.lit(8 + i).cast("bigint"), *corners)


@dataclass(frozen=True)
class TriangleCells(Cells):
    """Triangles of some level, 8 * 4^level of them; a number shifted right by two bits is the parent.

    A descent has no closed form, so cells and covers are folds over levels in lambdas: right at any radius, and slower
    than the other schemes, whose arithmetic runs in generated code."""

    level: int = 10

    def __post_init__(self) -> None:
        if not 0 <= self.level <= 26:
            raise ValueError("level must be 0 to 26")

    def _fold(self, start: Column, step) -> Column:
        """step applied level times."""
        return F.aggregate(F.sequence(F.lit(1), F.lit(self.level)), start, lambda state, _: step(state)) if self.level else start

    def cell_of(self, ra: Column, dec: Column) -> Column:
        """The triangle of a point; on a border, the one in the middle, or the one that comes later."""
        quarter = F.least(F.lit(3), F.greatest(F.lit(0), F.floor(ra / 90))).cast("int")
        roots = F.array(*(_root(i) for i in range(8)))
        start = F.when(dec < 0, roots[quarter]).otherwise(roots[F.lit(7) - quarter])

        def down(p: Column) -> Column:
            def child(u: Column, v: Column, w: Column, four: list[Column]) -> Column:
                return F.when(_volume(v, w, p) < 0, four[0]).when(_volume(w, u, p) < 0, four[1]).when(_volume(u, v, p) < 0, four[2]).otherwise(four[3])

            return self._fold(start, lambda t: _split(t, child))["sid"]

        return F.when(ra.isNotNull() & dec.isNotNull(), _let(_point(ra, dec), down))

    def cells_over(self, ra: Column, dec: Column, theta: Column | float) -> Column:
        """Triangles whose circle about their middle comes within theta, level by level."""
        wide = F.radians(theta if isinstance(theta, Column) else F.lit(float(theta)))

        def down(p: Column) -> Column:
            def near(t: Column) -> Column:
                def apart(m: Column) -> Column:
                    far = F.greatest(*(_angle(m, t[k]) for k in "abc"))
                    return _angle(m, p) <= far + wide + EPS

                return _let(_middle(t["a"], t["b"], t["c"]), apart)

            split = lambda t: _split(t, lambda u, v, w, four: F.filter(F.array(*four), near))
            start = F.filter(F.array(*(_root(i) for i in range(8))), near)
            return F.transform(self._fold(start, lambda some: F.flatten(F.transform(some, split))), lambda t: t["sid"])

        return F.when(ra.isNotNull() & dec.isNotNull(), _let(_point(ra, dec), down))

    def explode_over(self, df: DataFrame, ra: str, dec: str, theta: Column | float, out: str = "sid") -> DataFrame:
        return df.withColumn(out, F.explode(self.cells_over(F.col(ra), F.col(dec), theta)))

    def assign(self, df: DataFrame, ra: str, dec: str, out: str = "sid") -> DataFrame:
        return df.withColumn(out, self.cell_of(F.col(ra), F.col(dec)))

    def parent(self, sid: Column, levels: int = 1) -> Column:
        return F.shiftright(sid, 2 * levels)

    def rows_over(self, ra: Column, dec: Column, theta: Column) -> tuple[Column, Column]:
        raise TypeError("a mesh has no rows; use cells_over")

    def row_over(self, ra: Column, dec: Column, theta: Column, row: Column) -> tuple[Column, Column]:
        raise TypeError("a mesh has no rows; use cells_over")

    def cell_at(self, ra: Column, dec: Column, theta: Column, row: Column, place: Column) -> Column:
        raise TypeError("a mesh has no rows; use cells_over")


def _angle(a: Column, b: Column) -> Column:
    """The angle between unit vectors, by the chord, which keeps its digits when it is small."""
    d = [a[k] - b[k] for k in "xyz"]
    return F.asin(F.least(F.lit(1.0), F.sqrt(sum((x * x for x in d[1:]), start=d[0] * d[0])) / 2)) * 2
