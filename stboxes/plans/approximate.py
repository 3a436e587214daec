"""The whole preprocessing: candidates, splits, assignment, boxes."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators import assign as A
from ..operators import split as S
from ..operators.candidates import object_signals, select_candidates
from ..operators.represent import boxes_single
from ..session import cut


def approximate(cells: DataFrame, split: str = "greedy", assign: str = "lookahead", k_max: int | None = 24, filter_sample: int | None = None, **budget) -> DataFrame:
    """Boxes of an archive under a budget (extra=, total_boxes= or extra_pct=).

    Cells are split once; curves end at k_max, so an assignment is best within that cap (greedy splits take None,
    for no cap; assign.unspent tells what a cap left over). With
    filter_sample, objects below the average volume of that many sampled objects keep a single box.
    """
    whole, kept = cells, None
    if filter_sample:
        kept = select_candidates(object_signals(cells), filter_sample).where("kept").select("object_id")
        whole = cells.join(kept, "object_id", "left_semi")
    made = cut({"greedy": S.split_greedy, "optimal": S.split_optimal}[split](whole, k_max), "splits")
    if "extra" not in budget:
        budget = {"extra": A.extra_boxes(made.count(), **budget)}
    share = {"greedy": A.assign_greedy, "lookahead": A.assign_lookahead, "optimal": A.assign_optimal}[assign](made, **budget)
    boxes = S.materialise(whole, made, share)
    return boxes if kept is None else boxes.unionByName(boxes_single(cells.join(kept, "object_id", "left_anti")))
