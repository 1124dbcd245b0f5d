"""Hierarchical equal-area cells on the sphere, after the published HEALPix formulas.

Twelve faces of n * n cells, n = 2^level; NESTED numbers interleave a cell's two places in its face, so a number
shifted right by two bits is the parent cell."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from math import asin, cos, degrees, pi, sin, sqrt

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import Cells

_L = lambda x: F.lit(x).cast("bigint")
#: Degrees and places by which covers are widened against rounding.
EPS = 1e-10
#: The declination where the belt ends, asin(2/3).
BELT = degrees(asin(2 / 3))


def _spread_byte(b: int) -> int:
    return sum((b >> i & 1) << (2 * i) for i in range(8))


def _table(values: list[int]) -> Column:
    """A constant array, made in one call instead of one for each entry."""
    return F.expr(f"array({', '.join(f'{v}L' for v in values)})")


def spread(x: Column, bits: int = 31) -> Column:
    """Puts the bits of a number below 2^bits at the even places, a byte at a time by a table of 256 entries; so the
    number's expression appears once a byte, and generated code stays small."""
    table = _table([_spread_byte(b) for b in range(256)])
    parts = [F.shiftleft(table[F.shiftright(x, 8 * i).bitwiseAND(_L(255)).cast("int")], 16 * i) for i in range(max(1, -(-bits // 8)))]
    out = parts[0]
    for p in parts[1:]:
        out = out.bitwiseOR(p)
    return out


def gather(x: Column, bits: int = 31) -> Column:
    """Undoes spread for a number of so many bits at the even places; bits at odd places are dropped."""
    table = _table([sum((b >> (2 * i) & 1) << i for i in range(4)) for b in range(256)])
    parts = [F.shiftleft(table[F.shiftright(x, 8 * i).bitwiseAND(_L(255)).cast("int")], 4 * i) for i in range(max(1, -(-bits // 4)))]
    out = parts[0]
    for p in parts[1:]:
        out = out.bitwiseOR(p)
    return out


def settled(value: Column) -> Column:
    """A value that filters on it are not pushed below: the optimizer would copy its whole expression into them."""
    return F.explode(F.array(value))


@dataclass(frozen=True)
class HealpixCells(Cells):
    """cover `tight` takes the cells that an eight-sided outline of the disc touches in the cells' own diagonal
    coordinates; `inclusive` takes all cells whose centre is within theta plus the largest distance from a centre to its
    cell's corner, ring by ring, and serves discs too wide for an outline."""

    level: int = 13
    cover: str = "tight"

    def __post_init__(self) -> None:
        if not 0 <= self.level <= 29 or self.cover not in ("tight", "inclusive"):
            raise ValueError("level must be 0 to 29 and cover tight or inclusive")

    @property
    def n(self) -> int:
        return 1 << self.level

    @property
    def reach(self) -> float:
        """The largest angle from a cell's centre to its corner, in degrees."""
        t, z1, z2 = pi / (4 * self.n), 2 / 3, 1 - (1 - 1 / self.n) ** 2 / 3
        c1, c2 = sqrt(1 - z1 * z1), sqrt(1 - z2 * z2)
        chord = sqrt((c1 * cos(t) - c2) ** 2 + (c1 * sin(t)) ** 2 + (z1 - z2) ** 2)
        return degrees(2 * asin(min(1.0, chord / 2)))

    @property
    def area(self) -> float:
        """Square degrees of a cell."""
        return 4 * pi * (180 / pi) ** 2 / (12 * self.n**2)

    # --- points

    def _cell(self, u: Column, v: Column) -> Column:
        """The cell of two whole diagonal numbers; both may run around the circle.

        The plane of diagonal numbers holds all twelve faces: the belt is continuous in it, and each quarter of a cap
        is a spike on the belt, so one rule serves everywhere."""
        n = self.n
        fu, fv = F.shiftright(u, self.level), F.shiftright(v, self.level)
        face = F.when(fu == fv, fu.bitwiseAND(_L(3)) + 4).when(fu < fv, fu.bitwiseAND(_L(3))).otherwise(fv.bitwiseAND(_L(3)) + 8)
        x, y = v.bitwiseAND(_L(n - 1)), _L(n - 1) - u.bitwiseAND(_L(n - 1))
        return F.shiftleft(face, 2 * self.level) + spread(x, self.level).bitwiseOR(F.shiftleft(spread(y, self.level), 1))

    def _diagonals(self, z: Column, t: Column, edge: Column) -> tuple[Column, Column]:
        """The whole diagonal numbers of sin(dec), of ra in quarter circles (0 <= t < 4) and of sqrt(3 (1 - |z|))."""
        n = self.n
        c = F.least(_L(3), F.floor(t))
        low = c * n + F.least(_L(n - 1), F.floor((t - c) * (edge * n)))
        high = (c + 2) * n - 1 - F.least(_L(n - 1), F.floor((F.lit(1.0) - (t - c)) * (edge * n)))
        belt, north = F.abs(z) <= 2 / 3, z > 0
        u = F.when(belt, F.floor((t + 0.5) * n - z * (0.75 * n))).when(north, low).otherwise(high)
        v = F.when(belt, F.floor((t + 0.5) * n + z * (0.75 * n))).when(north, high).otherwise(low)
        return u, v

    @staticmethod
    def _edge(dec: Column) -> Column:
        """sqrt(3 (1 - |sin dec|)), with its digits near a pole."""
        return F.abs(F.sin(F.radians(F.lit(90.0) - F.abs(dec)) / 2)) * sqrt(6)

    def cell_of(self, ra: Column, dec: Column) -> Column:
        return self._cell(*self._diagonals(F.sin(F.radians(dec)), ra / 90, self._edge(dec)))

    def assign(self, df: DataFrame, ra: str, dec: str, out: str = "sid") -> DataFrame:
        """cell_of in steps, each value computed once; see settled() before filtering on the cell."""
        df = df.withColumns({"__z": F.sin(F.radians(dec)), "__t": F.col(ra) / 90, "__m": self._edge(F.col(dec))})
        u, v = self._diagonals(*map(F.col, ("__z", "__t", "__m")))
        return df.withColumns({"__u": u, "__v": v}).withColumn(out, self._cell(F.col("__u"), F.col("__v"))).drop("__z", "__t", "__m", "__u", "__v")

    # --- ring order

    def with_ring(self, df: DataFrame, sid: str = "sid", out: str = "ring_sid") -> DataFrame:
        """df with each cell's number in RING order (rings from the north, each from ra 0 on), from its NESTED number.

        In steps, each value computed once; so is with_nested."""
        n = self.n
        face, c, x, y, u, v, ring, m = (F.col(f"__{k}") for k in ("face", "c", "x", "y", "u", "v", "ring", "m"))
        steps = [
            {"face": F.shiftright(sid, 2 * self.level), "x": gather(F.col(sid), self.level), "y": gather(F.shiftright(sid, 1), self.level)},
            {"c": face.bitwiseAND(_L(3)), "x": x.bitwiseAND(_L(n - 1)), "y": y.bitwiseAND(_L(n - 1))},
            {"u": F.when(face >= 8, c + 1).otherwise(c) * n + (_L(n - 1) - y), "v": F.when(face < 4, c + 1).otherwise(c) * n + x},
            {"ring": _L(2 * n) - (v - u)},
            {"m": F.least(ring, _L(4 * n) - ring), "start": self._ring_start(ring)},
        ]
        for step in steps:
            df = df.withColumns({f"__{k}": e for k, e in step.items()})
        # places in a ring: in a cap counted from its quarter's start, in the belt from ra 0
        in_cap = F.shiftright(c * 2 * m + (u + v + 1 - 2 * n - c * 2 * n) + m + 1, 1)
        in_belt = F.pmod(F.shiftright(u + v + 3 - n - F.pmod(ring - n + 1, _L(2)), 1) - 1, _L(4 * n)) + 1
        df = df.withColumn(out, settled(F.col("__start") + F.when(m < n, in_cap).otherwise(in_belt) - 1))
        return df.drop("__start", *(f"__{k}" for step in steps for k in step))

    def with_nested(self, df: DataFrame, ring_sid: str = "ring_sid", out: str = "sid") -> DataFrame:
        """df with each cell's NESTED number, from its number in RING order."""
        n, cap = self.n, 2 * self.n * (self.n - 1)
        number, k, r, ring, t = F.col(ring_sid), F.col("__k"), F.col("__r"), F.col("__ring"), F.col("__t")
        exact = F.when(r * 2 * (r - 1) > k, r - 1).when(r * 2 * (r + 1) <= k, r + 1).otherwise(r)  # the root is rounded
        north, south = number < cap, _L(12 * n * n - 1) - number < cap
        steps = [
            {"k": F.when(south, _L(12 * n * n - 1) - number).otherwise(number)},
            {"r": F.floor((F.sqrt(k.cast("double") * 2 + 1) + 1) / 2)},
            {"r": exact},
            {"ring": F.when(north, r).when(south, _L(4 * n) - r).otherwise(F.floor((number - cap) / (4 * n)) + n)},
            {"t": (number - self._ring_start(ring) + F.when(self._ring_shift(ring) == 0.5, 0.5).otherwise(0.0)) * 4 / self._ring_size(ring), "z": self._ring_z(ring)},
            dict(zip("uv", self._diagonals(F.col("__z"), t, F.least(ring, _L(4 * n) - ring) / F.lit(float(n))), strict=True)),
        ]
        for step in steps:
            df = df.withColumns({f"__{name}": e for name, e in step.items()})
        return df.withColumn(out, settled(self._cell(F.col("__u"), F.col("__v")))).drop(*(f"__{name}" for step in steps for name in step))

    def _ring_start(self, r: Column) -> Column:
        """How many cells come before a ring."""
        n = self.n
        q = _L(4 * n) - r
        return F.when(r < n, r * 2 * (r - 1)).when(r <= 3 * n, (r - n) * (4 * n) + 2 * n * (n - 1)).otherwise(_L(12 * n * n) - q * 2 * (q + 1))

    # --- covers

    def explode_over(self, df: DataFrame, ra: str, dec: str, theta: Column | float, out: str = "sid") -> DataFrame:
        """Two or three explodes in one branch, in steps that keep what rows and places share.

        Only radii that differ from row to row and may exceed what boxes serve take two branches."""
        if self.cover != "tight":
            return self._by_rings(df, ra, dec, theta if isinstance(theta, Column) else F.lit(float(theta)), out)
        if not isinstance(theta, Column):
            return (self._by_boxes if theta <= self.widest else self._by_rings)(df, ra, dec, F.lit(float(theta)), out)
        if self.widest <= 0:
            return self._by_rings(df, ra, dec, theta, out)
        small = F.coalesce(theta <= self.widest, F.lit(False))
        return self._by_boxes(df.where(small), ra, dec, theta, out).unionByName(self._by_rings(df.where(~small), ra, dec, theta, out))

    @property
    def widest(self) -> float:
        """The largest radius in degrees whose boxes are narrower than a face; a box reaches 3.8 theta n at most."""
        return degrees((self.n - 3) / (8 * self.n))

    def _by_boxes(self, df: DataFrame, ra: str, dec: str, theta: Column, out: str) -> DataFrame:
        own = lambda name: F.col(f"__{name}")
        kept = df.columns
        for step in (self._frame, self._quarters):
            df = df.withColumns({f"__{k}": c for k, c in step(own, F.col(ra), F.col(dec), theta).items()})
        df = df.withColumn("__q", F.explode(F.sequence("__first", "__last")))
        df = df.withColumns({f"__{k}": c for k, c in self._box(own, F.col(dec), theta).items()})
        df = df.withColumn("__p", F.explode(F.sequence("__plo", "__phi")))
        lo, hi = self._row(own, own("p"))
        df = df.withColumns({"__lo": lo, "__hi": hi}).where("__hi >= __lo").withColumn("__k", F.explode(F.sequence("__lo", "__hi")))
        df = df.where(self._owned(own, own("p"), own("k")))
        north = F.col(dec) >= 0
        df = df.withColumns({"__u": F.when(north, own("p")).otherwise(own("k")), "__v": F.when(north, own("k")).otherwise(own("p"))})
        return df.select(*(F.col(c) for c in kept if c != out), self._cell(own("u"), own("v")).alias(out))

    def cells_over(self, ra: Column, dec: Column, theta: Column | float) -> Column:
        """The cover of a disc as an array: the steps of explode_over as nested lambdas."""
        t = theta if isinstance(theta, Column) else F.lit(float(theta))
        rings = super().cells_over(ra, dec, t)
        if self.cover != "tight" or self.widest <= 0 or (not isinstance(theta, Column) and theta > self.widest):
            return rings
        let = lambda made, use: F.flatten(F.transform(F.array(F.struct(*(c.alias(k) for k, c in made.items()))), use))
        also = lambda one, two: lambda name: two[name] if name in ("q", "first", "last") and not isinstance(two, Column) else one(name)

        def quarters(f: Column) -> Column:
            g = lambda name: f[name]
            made = {k: g(k) for k in ("t", "z", "m", "w", "pole")} | self._quarters(g, ra, dec, t)
            return let(made, lambda h: F.flatten(F.transform(F.sequence(h["first"], h["last"]), lambda q: boxes(h, q))))

        def boxes(h: Column, q: Column) -> Column:
            frame = also(lambda name: h[name], {"q": q, "first": h["first"], "last": h["last"]})
            return let(self._box(frame, dec, t), lambda b: F.flatten(F.transform(F.sequence(b["plo"], b["phi"]), lambda p: row(frame, b, p))))

        def row(frame: Callable[[str], Column], b: Column, p: Column) -> Column:
            lo, hi = self._row(lambda name: b[name], p)
            some = F.when(hi >= lo, F.sequence(lo, hi)).otherwise(F.array().cast("array<bigint>"))
            north = dec >= 0
            return F.transform(
                F.filter(some, lambda k: self._owned(frame, p, k)), lambda k: self._cell(F.when(north, p).otherwise(k), F.when(north, k).otherwise(p))
            )

        boxed = let(self._frame(None, ra, dec, t), quarters)
        return boxed if not isinstance(theta, Column) else F.when(theta <= self.widest, boxed).otherwise(rings)

    def _frame(self, g, ra: Column, dec: Column, theta: Column) -> dict[str, Column]:
        """Of a disc: ra in quarter circles, |sin dec|, the width of the cap's spike at its centre, how far it reaches in
        ra (quarter circles), and whether it holds a pole. South is mirrored to the north."""
        pole = F.abs(dec) + theta + EPS >= 90
        reach = F.sin(F.radians(theta)) / F.cos(F.radians(dec))
        wide = F.when(pole, 1.0).otherwise(F.asin(F.least(F.lit(1.0), reach)) * (2 / pi) + EPS)
        return {"t": ra / 90, "z": F.abs(F.sin(F.radians(dec))), "m": self._edge(dec), "w": wide, "pole": pole}

    def _quarters(self, g, ra: Column, dec: Column, theta: Column) -> dict[str, Column]:
        """The quarters of the cap that a disc may touch; one, whichever, for a disc inside the belt."""
        capped = F.abs(dec) + theta + EPS > BELT
        end = lambda x: F.floor(F.when(capped, x).otherwise(g("t")))
        return {"first": F.when(g("pole"), _L(0)).otherwise(end(g("t") - g("w"))), "last": F.when(g("pole"), _L(3)).otherwise(end(g("t") + g("w")))}

    def _box(self, g, dec: Column, theta: Column) -> dict[str, Column]:
        """Bounds, in the diagonal numbers of a quarter's plane, of a disc: of either number, their sum and difference.

        Each is the centre's value and theta times the length of the value's gradient, the largest that the disc meets,
        with pad for what curvature adds. A quarter's plane continues beyond its borders, so that a disc that crosses
        them is bounded in each quarter's own plane. A disc that holds a pole fills the tips of all four spikes."""
        n, half = self.n, F.radians(theta)
        t, z, m, w, q = (g(x) for x in ("t", "z", "m", "w", "q"))
        s = t - q
        across = F.lit(12 / pi**2) / ((z + 1) * F.greatest(F.lit(1.0), m * m))
        pad = half * half * (1.5 * n) + (1e-9 * n + 1e-7)
        capped, belted = F.abs(dec) + theta + EPS > BELT, F.abs(dec) - theta - EPS < BELT
        up = lambda cap, belt: F.greatest(F.when(capped, cap).otherwise(0.0), F.when(belted, belt).otherwise(0.0))
        rise, fall = (z + 1) * 0.75, F.lit(1.0) - z * z
        arm = lambda x: F.abs(x) + w
        long = lambda x, y: half * n * F.sqrt(x + y) + pad
        square = lambda x: x * x
        tip = F.sin(F.radians(F.lit(90.0) - F.abs(dec) + theta) / 2) * (sqrt(6) / 2)  # half a spike's width at the disc's far side
        mid = lambda pole, cap, belt: F.when(g("pole"), pole).when(m <= 1, cap).otherwise(belt) * n
        wide = lambda x, pole: F.when(g("pole"), pole * n + pad).otherwise(x)
        p, k = mid(q + tip, q + s * m, t + 0.5 - z * 0.75), mid(q + 2 - tip, q + 2 - (F.lit(1.0) - s) * m, t + 0.5 + z * 0.75)
        pw, kw = (wide(long(across, up(rise * square(arm(x)), fall * 0.5625)), tip) for x in (s, F.lit(1.0) - s))
        all_of = F.lit(8.0)
        dw, tw = wide(long(F.lit(0.0), up(rise, fall * 2.25)) + pad, all_of), wide(long(across * 4, F.when(capped, rise * square(F.abs(s * 2 - 1) + w * 2)).otherwise(0.0)) + pad, all_of)
        return {
            "plo": F.floor(p - pw), "phi": F.floor(p + pw), "klo": F.floor(k - kw), "khi": F.floor(k + kw),
            "dlo": k - p - dw - 1, "dhi": k - p + dw + 1, "slo": k + p - tw - 2, "shi": k + p + tw,
        }

    def _row(self, g, p: Column) -> tuple[Column, Column]:
        """The first and last second diagonal number of a box's row."""
        return F.greatest(g("klo"), F.ceil(g("dlo") + p), F.ceil(g("slo") - p)), F.least(g("khi"), F.floor(g("dhi") + p), F.floor(g("shi") - p))

    def _owned(self, g, p: Column, k: Column) -> Column:
        """Whether a box's cell exists and, for a disc in several quarters, has its centre in this one."""
        there = F.abs(F.shiftright(k, self.level) - F.shiftright(p, self.level)) <= 1
        return there & ((g("first") == g("last")) | (F.shiftright(p + k + (1 - self.n), self.level + 1) == g("q")))

    def _by_rings(self, df: DataFrame, ra: str, dec: str, t: Column, out: str) -> DataFrame:
        a, d = F.col(ra), F.col(dec)
        first, last = self._rings(d, t)
        df = df.withColumn("__lo", first).withColumn("__hi", last)
        df = df.withColumn("__row", F.explode(F.sequence(F.least("__lo", "__hi"), "__hi"))).drop("__lo", "__hi")
        row, size, shift, z = (F.col(c) for c in ("__row", "__size", "__shift", "__z"))
        df = df.withColumn("__size", self._ring_size(row)).withColumn("__shift", self._ring_shift(row)).withColumn("__z", self._ring_z(row))
        df = df.withColumn("__half", self._ring_half(d, t, z)).withColumn("__lo", F.ceil((a - F.col("__half")) * size / 360 + shift))
        df = df.withColumn("__hi", F.least(F.floor((a + F.col("__half")) * size / 360 + shift), F.col("__lo") + size - 1))
        df = df.where("__hi >= __lo").withColumn("__place", F.explode(F.sequence("__lo", "__hi"))).drop("__lo", "__hi", "__half")
        df = df.withColumn("__t", F.pmod((F.pmod(F.col("__place") - 1, size) + 1 - shift) * 4 / size, F.lit(4.0)))
        u, v = self._diagonals(z, F.col("__t"), F.least(row, _L(4 * self.n) - row) / F.lit(float(self.n)))
        df = df.withColumns({"__u": u, "__v": v}).withColumn(out, self._cell(F.col("__u"), F.col("__v")))
        return df.drop("__row", "__size", "__shift", "__z", "__place", "__t", "__u", "__v")

    def face_of(self, ra: Column, dec: Column) -> Column:
        return F.shiftright(self.cell_of(ra, dec), 2 * self.level)

    def parent(self, sid: Column, levels: int = 1) -> Column:
        return F.shiftright(sid, 2 * levels)

    def children(self, sid: Column) -> Column:
        return F.transform(F.sequence(_L(0), _L(3)), lambda i: sid * 4 + i)

    # --- rings

    def _ring_size(self, r: Column) -> Column:
        n = self.n
        return F.greatest(_L(1), F.when(r < n, r * 4).when(r > 3 * n, (_L(4 * n) - r) * 4).otherwise(_L(4 * n)))

    def _ring_z(self, r: Column) -> Column:
        n = self.n
        q = _L(4 * n) - r
        return F.when(r < n, F.lit(1.0) - r * r / (3.0 * n * n)).when(r > 3 * n, q * q / (3.0 * n * n) - 1).otherwise(F.lit(4 / 3) - r * 2 / (3.0 * n))

    def _ring_shift(self, r: Column) -> Column:
        """Centres are at (j - shift) cells from ra 0, j from 1."""
        n = self.n
        return F.when((r < n) | (r > 3 * n), 0.5).otherwise(F.pmod(r - n + 1, _L(2)) / 2)

    def _ring_of(self, dec: Column) -> Column:
        """The ring, with a fraction, at a declination."""
        n, z = self.n, F.sin(F.radians(dec))
        cap = F.sqrt((F.lit(1.0) - F.abs(z)) * 3) * n
        return F.when(z > 2 / 3, cap).when(z < -2 / 3, F.lit(4.0 * n) - cap).otherwise(F.lit(2.0 * n) - z * (1.5 * n))

    def centre(self, ring: Column, place: Column) -> tuple[Column, Column]:
        """(ra, dec) of the centre of a ring's place, counted from 1."""
        size = self._ring_size(ring)
        return (F.pmod(place - 1, size) + 1 - self._ring_shift(ring)) * 360 / size, F.degrees(F.asin(self._ring_z(ring)))

    def _rings(self, dec: Column, theta: Column) -> tuple[Column, Column]:
        wide = theta + self.reach + EPS
        top, bottom = F.least(F.lit(90.0), dec + wide), F.greatest(F.lit(-90.0), dec - wide)
        return F.greatest(_L(1), F.floor(self._ring_of(top)) - 1), F.least(_L(4 * self.n - 1), F.ceil(self._ring_of(bottom)) + 1)

    def _ring_half(self, dec: Column, theta: Column, z: Column) -> Column:
        """How far along a ring its points are within theta and the reach; negative if none is.

        hav(da) is at most (hav(wide) - hav(ddec)) / (cos dec cos ring)."""
        wide = F.least(F.lit(180.0), theta + self.reach + EPS)
        a, b = F.sin(F.radians(wide) / 2), F.sin(F.radians(dec - F.degrees(F.asin(z))) / 2)
        down = F.cos(F.radians(dec)) * F.sqrt(F.lit(1.0) - z * z)
        spare = a * a - b * b + 1e-18
        arc = F.degrees(F.asin(F.sqrt(F.greatest(F.lit(0.0), spare) / F.greatest(down, F.lit(1e-300))))) * 2 + EPS
        return F.when(spare < 0, -1e9).when(down * (1 - 1e-12) <= spare, 180.0).otherwise(arc)

    def rows_over(self, ra: Column, dec: Column, theta: Column) -> tuple[Column, Column]:
        first, last = self._rings(dec, theta)
        return F.least(first, last), last

    def row_over(self, ra: Column, dec: Column, theta: Column, row: Column) -> tuple[Column, Column]:
        size, shift = self._ring_size(row), self._ring_shift(row)
        half = self._ring_half(dec, theta, self._ring_z(row))
        lo = F.ceil((ra - half) * size / 360 + shift)
        return lo, F.least(F.floor((ra + half) * size / 360 + shift), lo + size - 1)

    def cell_at(self, ra: Column, dec: Column, theta: Column, row: Column, place: Column) -> Column:
        size = self._ring_size(row)
        t = (F.pmod(place - 1, size) + 1 - self._ring_shift(row)) * 4 / size
        return self._cell(*self._diagonals(self._ring_z(row), F.pmod(t, F.lit(4.0)), F.least(row, _L(4 * self.n) - row) / F.lit(float(self.n))))
