"""Source lines by component: python tools/loc.py"""

from __future__ import annotations

from pathlib import Path

ROOT = Path(__file__).resolve().parent.parent
PARTS = {
    "point to cell, disc cover": ["skyjoin/cells"],
    "match and its forms": ["skyjoin/operators/match.py", "skyjoin/operators/replicate.py"],
    "workload, routing, passes": ["skyjoin/plans"],
    "baselines": ["skyjoin/operators/baselines.py"],
    "measures": ["skyjoin/metrics.py"],
    "functions": ["skyjoin/functions", "skyjoin/sql.py"],
    "sources and sinks": ["skyjoin/sources"],
    "streaming": ["skyjoin/streaming"],
    "queries and twins": ["skyjoin/queries", "skyjoin/catalogue.py"],
}


def lines(path: Path) -> int:
    """Lines that are neither empty nor only a comment."""
    files = [path] if path.is_file() else path.rglob("*.py")
    return sum(1 for f in files for x in f.read_text().splitlines() if x.strip() and not x.strip().startswith("#"))


if __name__ == "__main__":
    counts = {name: sum(lines(ROOT / p) for p in paths) for name, paths in PARTS.items()}
    for name, n in [*counts.items(), ("total", sum(counts.values()))]:
        print(f"{n:6d}  {name}")
