"""Text form of a query: SELECT .. FROM .. [WHERE ..] FUZZY GROUP BY a, b INTO t RANK BY expression LIMIT k
[TIES RANK | ROW_NUMBER] [SEMANTICS name] [METHOD SUMMARY | BASELINE | AUTO]."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.query import run_query
from ..operators.rank import WeightedSum
from .planner import choose
from .spec import FuzzyGroupQuery

CLAUSE = re.compile(r"^(?P<base>.*?)\s+FUZZY\s+GROUP\s+BY\s+(?P<on>[\w\s,]+?)\s+INTO\s+(?P<into>\d+)\s+RANK\s+BY\s+(?P<rank>.+?)\s+LIMIT\s+(?P<limit>\d+)(?:\s+TIES\s+(?P<ties>RANK|ROW_NUMBER))?(?:\s+SEMANTICS\s+(?P<semantics>\w+))?(?:\s+METHOD\s+(?P<method>SUMMARY|BASELINE|AUTO))?\s*;?\s*$", re.I | re.S)
TERM = re.compile(r"\s*([+-]?)\s*(?:(\d+)\s*\*\s*)?([A-Za-z_]\w*)\s*")


def parse_sum(text: str) -> WeightedSum:
    """2 * a - b + c as a weighted sum."""
    at, out = 0, []
    while at < len(text):
        m = TERM.match(text, at)
        if not m or (out and not m[1]):
            raise ValueError(f"not a weighted sum: {text}")
        out.append((m[3], int(m[2] or 1) * (-1 if m[1] == "-" else 1)))
        at = m.end()
    return WeightedSum(tuple(out))


def fuzzy_sql(spark: SparkSession, text: str, key: tuple[str, ...], **options) -> DataFrame:
    """Runs the text; what stands before FUZZY is ordinary SQL over registered views."""
    m = CLAUSE.match(text.strip())
    if not m:
        raise ValueError("expected: SELECT .. FUZZY GROUP BY columns INTO number RANK BY weighted sum LIMIT number")
    options |= {k: m[k].lower() for k in ("ties", "semantics") if m[k]}
    q = FuzzyGroupQuery(tuple(c.strip() for c in m["on"].split(",")), int(m["into"]), parse_sum(m["rank"]), int(m["limit"]), key, **options)
    df = spark.sql(m["base"])
    if missing := [c for c in (*q.cluster_on, *q.rank_by.names, *key) if c not in df.columns]:
        raise ValueError(f"not among the selected columns: {missing}")
    wrong = [f.name for f in df.schema if f.name in q.cluster_on and f.dataType.typeName() not in ("integer", "long", "short", "byte")]
    if wrong:
        df = df.withColumns({c: F.col(c).cast("long") for c in wrong})
    method = (m["method"] or "SUMMARY").lower()
    if method == "auto":  # a count of the qualifying rows decides
        method = choose(df.count(), q).method
    return run_query(df, q, method)
