"""SQL that finds the same answers by brute force, for checks in DuckDB."""

from __future__ import annotations

from keytide.sources.frames import Frame


def masks(frame: Frame, where: str = "TRUE") -> str:
    """Weighted differences: every ordered pair."""
    bits = " | ".join(f"(CASE WHEN a.{n} IS DISTINCT FROM b.{n} THEN {1 << i} ELSE 0 END)" for i, n in enumerate(frame.attributes))
    return f"WITH t AS (SELECT *, row_number() OVER () AS _n FROM {frame.sql} WHERE {where}), p AS (SELECT CAST({bits} AS BIGINT) AS diff_mask FROM t a JOIN t b ON a._n < b._n) SELECT diff_mask, CAST(2 * count(*) AS BIGINT) AS weight FROM p GROUP BY diff_mask"


def valid_sets(frame: Frame, where: str, tag: str) -> str:
    """CTEs: {tag}s holds the minimal dependencies (rhs, lhs_mask), from group counts of all attribute sets."""
    cols, m = ", ".join(reversed(frame.attributes)), len(frame.attributes)
    full = (1 << m) - 1
    return f"""{tag}t AS (SELECT * FROM {frame.sql} WHERE {where}),
{tag}g AS (SELECT GROUPING_ID({cols}) AS gid FROM {tag}t GROUP BY CUBE ({cols})),
{tag}n AS (SELECT CAST({full} - gid AS BIGINT) AS mask, count(*) AS n FROM {tag}g GROUP BY gid),
{tag}a AS (SELECT range AS rhs, CAST(1 AS BIGINT) << range AS own FROM range(0, {m})),
{tag}v AS (SELECT a.rhs, x.mask FROM {tag}a a JOIN {tag}n x ON (x.mask & a.own) = 0 JOIN {tag}n y ON y.mask = (x.mask | a.own) AND x.n = y.n),
{tag}s AS (SELECT v.rhs, v.mask AS lhs_mask FROM {tag}v v WHERE NOT EXISTS (SELECT 1 FROM {tag}v w JOIN {tag}a b ON (v.mask & b.own) <> 0 AND w.mask = v.mask - b.own WHERE w.rhs = v.rhs))"""


def named(frame: Frame, source: str) -> str:
    names = ", ".join(f"'{n}'" for n in frame.attributes)
    held = "list_filter([" + ", ".join(f"CASE WHEN lhs_mask & {1 << i} <> 0 THEN '{n}' END" for i, n in enumerate(frame.attributes)) + "], lambda x: x IS NOT NULL)"
    return f"SELECT CAST(rhs AS INTEGER) AS rhs, lhs_mask, [{names}][rhs + 1] AS rhs_name, array_to_string({held}, ',') AS lhs_names FROM {source}"


def sigma(frame: Frame, where: str = "TRUE") -> str:
    return f"WITH {valid_sets(frame, where, 'x')} {named(frame, 'xs')}"


def sigma_change(frame: Frame, before: str, after: str) -> str:
    key = "CAST(rhs AS INTEGER) AS rhs, lhs_mask"
    return f"""WITH {valid_sets(frame, before, 'x')}, {valid_sets(frame, after, 'y')}
SELECT {key}, 'added' AS change FROM (SELECT * FROM ys EXCEPT SELECT * FROM xs) UNION ALL SELECT {key}, 'removed' AS change FROM (SELECT * FROM xs EXCEPT SELECT * FROM ys)"""


def edges(frame: Frame, where: str = "TRUE") -> str:
    """CTEs ending in e(rhs, edge_mask): all edges of every right-hand attribute."""
    m = len(frame.attributes)
    return f"w AS ({masks(frame, where)}), e AS (SELECT DISTINCT range AS rhs, diff_mask - (CAST(1 AS BIGINT) << range) AS edge_mask FROM w JOIN range(0, {m}) ON (diff_mask & (CAST(1 AS BIGINT) << range)) <> 0)"


def fmin(frame: Frame, where: str = "TRUE") -> str:
    return f"WITH {edges(frame, where)} SELECT rhs, edge_mask FROM e WHERE NOT EXISTS (SELECT 1 FROM e f WHERE f.rhs = e.rhs AND f.edge_mask <> e.edge_mask AND (f.edge_mask & e.edge_mask) = f.edge_mask)"


def all_edges(frame: Frame, where: str) -> str:
    return f"WITH {edges(frame, where)} SELECT rhs, edge_mask FROM e"
