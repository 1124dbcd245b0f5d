"""One door to all orders of work."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..cells import HealpixCells
from ..operators.match import MatchConfig
from . import passes
from .framework import MatchPlan

ORDERS = ("one_pass", "sliced", "overlapped", "two_level", "chunked", "routed")


def match_in_order(ref: DataFrame, sam: DataFrame, order: str = "one_pass", config: MatchConfig = MatchConfig(), level: int | None = None, slices: int = 4, bins: int = 8, bits: int = 0) -> DataFrame:
    """(ref_id, sam_id, sep_deg) by any order of work; all give the same pairs.

    level picks the equal-area cells of that level in place of config's scheme; slices is for the sliced and overlapped
    orders; bins and bits (see MatchPlan) for the routed one. two_level has zone cells of its own."""
    if level is not None:
        config = config.but(scheme=HealpixCells(level))
    if order == "one_pass":
        return passes.one_pass(ref, sam, config)
    if order in ("sliced", "overlapped"):
        return getattr(passes, order)(ref, sam, config, slices)
    if order == "two_level":
        return passes.two_level(ref, sam, config.theta)
    if order == "chunked":
        return passes.chunked(ref, sam, config)
    if order == "routed":
        return MatchPlan(ref, sam, config, bins, bits).join()
    raise ValueError(f"no order {order}; there are {ORDERS}")
