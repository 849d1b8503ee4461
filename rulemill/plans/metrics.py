"""Measures of a run: time by pass, scans, sets counted, space."""

from __future__ import annotations

from rulemill.model import MiningResult


def timeline(result: MiningResult) -> list[dict]:
    """Seconds by pass: candidates, counting; preparation apart."""
    rows = [{"pass": "prepare", "generate": 0.0, "count": result.s_prepare}]
    return rows + [{"pass": p.k, "generate": p.s_generate, "count": p.s_count, "strategy": p.strategy, "scans": p.scans} for p in result.passes]


def data_passes(result: MiningResult) -> int:
    """Full scans of the baskets: one for each pass, more for a pass that counts its candidates in parts."""
    return sum(p.scans for p in result.passes)


def itemsets_counted(result: MiningResult) -> int:
    return sum(p.n_candidates or 0 for p in result.passes)


def space_model(rows: int, baskets: int, items: int) -> dict[str, int]:
    """Upper bounds in integers: sorted rows or an index, the cached copy, tid-lists."""
    return {"sorted_rows": 2 * rows, "cached_copy": rows + baskets, "tid_lists": items + rows}


def sampling_floor(result: MiningResult) -> float:
    """Least seconds a sampling run can need: its full pass counts at least what the dearest pass counts."""
    return max((p.s_count for p in result.passes), default=0.0)
