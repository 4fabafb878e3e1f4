"""All queries of the engine with their SQL: name -> (function of session and folder, SQL or None)."""

from __future__ import annotations

from .operators import baselines, collect, encode, factor, gp, kmeans, lasso, logical, mapping, measures, relational
from .plans import experiments, schedule, session
from .sources import configs, repository
from .streaming import readings
from .targets import sparksql
from .workloads import kv, olap, oltp, wiki

MODULES = [collect, encode, factor, kmeans, lasso, mapping, gp, baselines, measures, schedule, session, experiments, configs, repository, kv, oltp, wiki, olap, relational, readings, sparksql, logical]


def registered() -> dict:
    out: dict = {}
    for m in MODULES:
        for name, pair in m.QUERIES.items():
            if name in out:
                raise ValueError(f"two queries are named {name}")
            out[name] = pair
    return out
