"""SQL for users: predefined and free queries with parameters, and a cross-match pattern that is expanded into joins.

The pattern ``XMATCH(left AS a, right AS b, x, y, tolerance_x, tolerance_y)`` in a FROM clause stands for the pairs of
rows of two views whose x and y are within the tolerances. It becomes a join on cells as wide as twice the tolerance.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

_NAME, _NUMBER = r"[A-Za-z_]\w*", r"[0-9.]+(?:[eE][-+]?\d+)?"
_PATTERN = re.compile(rf"XMATCH\s*\(\s*({_NAME})\s+AS\s+({_NAME})\s*,\s*({_NAME})\s+AS\s+({_NAME})\s*,\s*({_NAME})\s*,\s*({_NAME})\s*,\s*({_NUMBER})\s*,\s*({_NUMBER})\s*\)", re.IGNORECASE)


def _expand(m: re.Match) -> str:
    left, a, right, b, x, y, tx, ty = m.groups()
    if float(tx) <= 0 or float(ty) <= 0:
        raise ValueError("XMATCH: tolerances above 0")
    wx, wy = 2 * float(tx), 2 * float(ty)
    home = f"(SELECT *, floor({x} / {wx}D) AS xm_0, floor({y} / {wy}D) AS xm_1 FROM {left}) AS {a}"
    around = lambda c, t, w: f"explode(sequence(floor(({c} - {t}D) / {w}D - 1e-9D), floor(({c} + {t}D) / {w}D + 1e-9D)))"
    copies = f"(SELECT *, {around(y, ty, wy)} AS xm_1 FROM (SELECT *, {around(x, tx, wx)} AS xm_0 FROM {right})) AS {b}"
    return f"{home} JOIN {copies} ON {a}.xm_0 = {b}.xm_0 AND {a}.xm_1 = {b}.xm_1 AND abs({a}.{x} - {b}.{x}) <= {tx}D AND abs({a}.{y} - {b}.{y}) <= {ty}D"


def xmatch_sql(text: str) -> str:
    """The text with each pattern expanded."""
    return _PATTERN.sub(_expand, text)


def run_sql(spark: SparkSession, text: str, views: dict[str, DataFrame] | None = None, **parameters) -> DataFrame:
    """A query over temporary views; :name in the text is a parameter."""
    for name, df in (views or {}).items():
        df.createOrReplaceTempView(name)
    return spark.sql(xmatch_sql(text), args=parameters or None)


#: Name: text. Views events_at and lines_at hold rows with cells, z and region_id.
PREDEFINED = {
    "region_rows": "SELECT region_id, count(*) AS n FROM events_at GROUP BY region_id",
    "box": "SELECT event_id, region_id, value FROM events_at WHERE c0 >= :x0 AND c0 < :x1 AND c1 >= :y0 AND c1 < :y1",
    "pairs": "SELECT a.event_id AS left_id, b.event_id AS right_id FROM XMATCH(clicks AS a, purchases AS b, secs, value, 600, 2.0)",
}


def register_near(spark: SparkSession, view: str, name: str = "near_objects") -> None:
    """A SQL table function: name(x, y, r) gives obj_id and dist of the view's objects (obj_id, x, y) within r."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(px DOUBLE, py DOUBLE, r DOUBLE) RETURNS TABLE (obj_id BIGINT, dist DOUBLE) RETURN SELECT o.obj_id, sqrt((o.x - px) * (o.x - px) + (o.y - py) * (o.y - py)) FROM {view} o WHERE o.x BETWEEN px - r AND px + r AND o.y BETWEEN py - r AND py + r AND sqrt((o.x - px) * (o.x - px) + (o.y - py) * (o.y - py)) <= r")


def register_descend(spark: SparkSession, histogram_json: str, space, name: str = "descend") -> None:
    """A Python table function over one histogram: name(x0, x1, y0, y1) gives the nodes a descent for that box looks at."""
    from pyspark.sql.functions import udtf

    from ..plans.histogram import Histogram

    h = Histogram.from_json(space, histogram_json)
    nodes = [(n.depth, n.prefix, n.lo, n.hi, not n.children, [(c.depth, c.prefix) for c in n.children]) for n in h.walk()]

    @udtf(returnType="depth int, prefix bigint, is_leaf boolean, hit boolean")
    class Descend:
        def eval(self, x0: int, x1: int, y0: int, y1: int):
            by = {(d, p): (lo, hi, leaf, kids) for d, p, lo, hi, leaf, kids in nodes}
            stack = [(0, 0)]
            while stack:
                depth, prefix = stack.pop()
                lo, hi, leaf, kids = by[depth, prefix]
                hit = lo[0] < x1 and x0 < hi[0] and lo[1] < y1 and y0 < hi[1]
                yield depth, prefix, leaf, hit
                if hit:
                    stack.extend(kids)

    spark.udtf.register(name, Descend)
