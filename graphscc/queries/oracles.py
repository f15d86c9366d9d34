"""SQL of components by transitive closure, for graphs whose closure fits."""

from __future__ import annotations


def closure_sql(edges: str) -> str:
    """(a, b): b can be reached from a by one step or more, loops left out."""
    return (
        f"WITH RECURSIVE e AS (SELECT DISTINCT src, dst FROM ({edges}) WHERE src <> dst), "
        "r(a, b) AS (SELECT src, dst FROM e UNION SELECT r.a, e.dst FROM r JOIN e ON r.b = e.src) SELECT a, b FROM r"
    )


def scc_sql(edges: str) -> str:
    """(vertex, component): the least vertex that is mutually reachable."""
    return (
        f"WITH raw AS ({edges}), v AS (SELECT src AS id FROM raw UNION SELECT dst FROM raw), p AS ({closure_sql(edges)}), "
        "m AS (SELECT x.a AS id, min(x.b) AS low FROM p x JOIN p y ON x.a = y.b AND x.b = y.a GROUP BY x.a) "
        "SELECT v.id AS vertex, coalesce(least(v.id, m.low), v.id) AS component FROM v LEFT JOIN m ON v.id = m.id"
    )


def grouped_scc_sql(edges: str, by: str) -> str:
    """(by, vertex, component): the same inside each group."""
    return (
        f"WITH RECURSIVE raw AS ({edges}), v AS (SELECT {by}, src AS id FROM raw UNION SELECT {by}, dst FROM raw), "
        f"e AS (SELECT DISTINCT {by}, src, dst FROM raw WHERE src <> dst), "
        f"r(g, a, b) AS (SELECT {by}, src, dst FROM e UNION SELECT r.g, r.a, e.dst FROM r JOIN e ON r.b = e.src AND r.g = e.{by}), "
        "m AS (SELECT x.g, x.a AS id, min(x.b) AS low FROM r x JOIN r y ON x.g = y.g AND x.a = y.b AND x.b = y.a GROUP BY x.g, x.a) "
        f"SELECT v.{by}, v.id AS vertex, coalesce(least(v.id, m.low), v.id) AS component FROM v LEFT JOIN m ON v.id = m.id AND v.{by} = m.g"
    )
