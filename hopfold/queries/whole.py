"""Every query on the thin shop graph once more on the whole one, as <name>_whole: no order line and no pattern is left out.

A query has SQL only where that lists neither walks nor instances, as hundreds of
millions of them are too many for a check; tests compare the others on a small table.
"""

from __future__ import annotations

from hopfold import graph as G
from hopfold.queries import distribution, layers, relational, selection, udfs, workloads
from hopfold.queries import sqltext as Q

THIN, WHOLE = Q.GRAPHS["shop_thin"], Q.GRAPHS["shop"]
_FAMILIES = (selection, layers, distribution, relational, udfs, workloads)
_THIN_WITHOUT_SQL = ("part_labelprop", "m_overlap_200", "m_stage_breakdown", "agg_approx_percentile", "agg_topk_sketch", "train_walk", "w_epochs")

QUERIES: dict = {}
ORACLES: dict = {}
#: SQL of all of them that differ from the thin query in the graph only.
SMALL_ORACLES: dict = {}


def _whole(fn):
    def run(s, d):
        with G.whole_shop():
            return fn(s, d)

    return run


for _m in _FAMILIES:
    for _name, _fn in _m.QUERIES.items():
        _sql = _m.ORACLES.get(_name, "")
        if THIN not in _sql and _name not in _THIN_WITHOUT_SQL:
            continue
        QUERIES[f"{_name}_whole"] = _whole(_fn)
        if THIN in _sql and selection.SMALL not in _sql:
            SMALL_ORACLES[f"{_name}_whole"] = _sql.replace(THIN, WHOLE)
            if not any(f"\n{cte} AS" in _sql or f" {cte} AS" in _sql for cte in ("i_", "all_", "s0_")):
                ORACLES[f"{_name}_whole"] = _sql.replace(THIN, WHOLE)
