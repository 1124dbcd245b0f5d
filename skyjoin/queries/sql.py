"""Building blocks of the SQL twins."""

from __future__ import annotations

from ..cells import HealpixCells
from ..cells.zones import EPS
from ..fixtures import THETA, catalog_sql

ZONE = 0.00716


def with_catalogs(*names: str, payload: bool = False) -> str:
    """WITH clause of catalogs under their letters."""
    return "WITH " + ", ".join(f"{n} AS ({catalog_sql(n, payload)})" for n in dict.fromkeys(names))


def sep(a: str = "a", b: str = "b") -> str:
    """Separation of two rows with ra and dec."""
    return f"(2 * degrees(asin(least(1.0, sqrt(pow(sin(radians({b}.dec - {a}.dec) / 2), 2) + cos(radians({a}.dec)) * cos(radians({b}.dec)) * pow(sin(radians({b}.ra - {a}.ra) / 2), 2))))))"


def pair_rows(ref: str, sam: str, theta: float = THETA, also: str = "") -> str:
    """Brute force: (ref_id, sam_id, sep, and both objects) of all pairs within theta, from catalogs already named."""
    return (
        f"SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, {sep()} AS sep, a.obj_id AS ref_obj, b.obj_id AS sam_obj FROM {ref} a JOIN {sam} b "
        f"ON b.dec BETWEEN a.dec - {theta + 1e-9} AND a.dec + {theta + 1e-9} WHERE {sep()} <= {theta} {also}"
    )


def pairs(ref: str, sam: str, theta: float = THETA, also: str = "") -> str:
    return f"{with_catalogs(ref, sam)} SELECT ref_id, sam_id, round(sep, 6) AS sep_deg FROM ({pair_rows(ref, sam, theta, also)})"


def zone_of(dec: str, h: float = ZONE) -> str:
    top = -(-180 // h)
    return f"CAST(least({int(top) - 1}, greatest(0, floor(({dec} + 90) / {h}))) AS BIGINT)"


def bins_of(zone: str, h: float = ZONE) -> str:
    return f"CAST(greatest(1, floor(cos(radians(least(90.0, greatest(abs({zone} * {h} - 90), abs({zone} * {h} - 90 + {h}))))) * 360 / {h})) AS BIGINT)"


def zone_cells(rows: str, h: float = ZONE) -> str:
    """Rows with sid, the zone cell of each."""
    return f"SELECT * EXCLUDE (k, n), k * 1048576 + least(n - 1, CAST(floor(ra * n / 360) AS BIGINT)) AS sid FROM (SELECT *, {bins_of('k', h)} AS n FROM (SELECT *, {zone_of('dec', h)} AS k FROM ({rows})))"


def zone_copies(rows: str, theta: float = THETA, h: float = ZONE) -> str:
    """Rows with sid, one for each zone cell that the disc touches."""
    wide = f"CASE WHEN abs(dec) + {theta} >= 90 THEN 180.0 ELSE degrees(asin(least(1.0, sin(radians({theta})) / cos(radians(dec))))) + {EPS} END"
    zones = f"SELECT *, unnest(range({zone_of(f'(dec - {theta} - {EPS})', h)}, {zone_of(f'(dec + {theta} + {EPS})', h)} + 1)) AS k, {wide} AS w FROM ({rows})"
    spans = f"SELECT *, CAST(floor((ra - w) * n / 360) AS BIGINT) AS lo, CAST(floor((ra + w) * n / 360) AS BIGINT) AS hi FROM (SELECT *, {bins_of('k', h)} AS n FROM ({zones}))"
    places = f"SELECT *, unnest(range(lo, least(hi, lo + n - 1) + 1)) AS p FROM ({spans})"
    return f"SELECT * EXCLUDE (k, w, n, lo, hi, p), k * 1048576 + ((p % n) + n) % n AS sid FROM ({places})"


def _spread(x: str, level: int) -> str:
    return f"CAST(list_sum(list_transform(range(0, {max(1, level)}), lambda i: (({x} >> i) & 1) << (2 * i))) AS BIGINT)"


def healpix_cells(rows: str, level: int, z: str = "sin(radians(dec))", t: str = "ra / 90", edge: str = "abs(sin(radians(90 - abs(dec)) / 2)) * sqrt(6)") -> str:
    """Rows with sid, the equal-area cell of each."""
    n = 1 << level
    a = f"SELECT *, {z} AS z, {t} AS t, {edge} AS g FROM ({rows})"
    b = f"SELECT *, CAST(floor((t + 0.5) * {n} - z * {0.75 * n}) AS BIGINT) AS u, CAST(floor((t + 0.5) * {n} + z * {0.75 * n}) AS BIGINT) AS v, CAST(least(3, floor(t)) AS BIGINT) AS c FROM ({a})"
    c = f"SELECT *, u // {n} AS fu, v // {n} AS fv, CAST(least({n - 1}, floor((t - c) * (g * {n}))) AS BIGINT) AS p, CAST(least({n - 1}, floor((1.0 - (t - c)) * (g * {n}))) AS BIGINT) AS q FROM ({b})"
    belt, north = "abs(z) <= 2 / 3.0::DOUBLE", "z > 0"
    face = f"CASE WHEN {belt} THEN CASE WHEN fu = fv THEN 4 + fu % 4 WHEN fu < fv THEN fu % 4 ELSE 8 + fv % 4 END WHEN {north} THEN c ELSE c + 8 END"
    x = f"CASE WHEN {belt} THEN v % {n} WHEN {north} THEN {n - 1} - q ELSE p END"
    y = f"CASE WHEN {belt} THEN {n - 1} - u % {n} WHEN {north} THEN {n - 1} - p ELSE q END"
    d = f"SELECT *, {face} AS face, {x} AS x, {y} AS y FROM ({c})"
    return f"SELECT * EXCLUDE (z, t, g, u, v, c, fu, fv, p, q, face, x, y), face * {n * n} + ({_spread('x', level)} | ({_spread('y', level)} << 1)) AS sid FROM ({d})"


def healpix_centres(level: int) -> str:
    """(ra, dec, sid) of every cell's centre, ring by ring."""
    n = 1 << level
    rings = f"SELECT r, least(r, {4 * n} - r) AS m FROM range(1, {4 * n}) AS x(r)"
    ring = f"SELECT r, m, CASE WHEN m < {n} THEN 4 * m ELSE {4 * n} END AS size, CASE WHEN r < {n} THEN 1 - r * r / {3.0 * n * n} WHEN r > {3 * n} THEN m * m / {3.0 * n * n} - 1 ELSE 4 / 3.0::DOUBLE - 2 * r / {3.0 * n} END AS zz, CASE WHEN m < {n} THEN 0.5 ELSE ((r - {n} + 1) % 2) / 2.0 END AS shift FROM ({rings})"
    places = f"SELECT *, unnest(range(1, size + 1)) AS j FROM ({ring})"
    rows = f"SELECT zz, m, (j - shift) * 4.0 / size AS tt, ((j - shift) * 360.0 / size) % 360 AS ra, degrees(asin(zz)) AS dec FROM ({places})"
    return f"SELECT ra, dec, sid FROM ({healpix_cells(rows, level, 'zz', 'tt', f'm / {float(n)}')})"


def healpix_copies(rows: str, theta: float, level: int) -> str:
    """Rows with sid, one for each cell whose centre is within theta and the cells' largest reach."""
    wide = theta + HealpixCells(level).reach
    return f"SELECT a.*, b.sid FROM ({rows}) a JOIN ({healpix_centres(level)}) b ON {sep()} <= {wide}"


def histogram(ref: str, sam: str) -> str:
    """(sid, n_ref, n_sam) of two queries with sid."""
    return f"SELECT sid, coalesce(x.n, 0)::BIGINT AS n_ref, coalesce(y.n, 0)::BIGINT AS n_sam FROM (SELECT sid, count(*) AS n FROM ({ref}) GROUP BY sid) x FULL JOIN (SELECT sid, count(*) AS n FROM ({sam}) GROUP BY sid) y USING (sid)"


