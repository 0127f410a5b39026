"""Searches and their measures as SQL text, for checking against another engine."""

from __future__ import annotations


def reach(edges: str, roots: str | int = 0) -> str:
    """CTEs e(graph_id, src, dst) and b(graph_id, v, level): every vertex reached."""
    start = f"SELECT 0::BIGINT AS graph_id, {roots}::BIGINT AS v" if isinstance(roots, int) else roots
    return f"""WITH RECURSIVE e AS (SELECT DISTINCT graph_id, src, dst FROM ({edges})), r0 AS ({start}),
      b(graph_id, v, level) USING KEY (graph_id, v) AS (
        SELECT graph_id, v, 0::INTEGER FROM r0
        UNION
        SELECT e.graph_id, e.dst, (min(b.level) + 1)::INTEGER FROM b JOIN e ON e.graph_id = b.graph_id AND e.src = b.v
          LEFT JOIN recurring.b s ON s.graph_id = e.graph_id AND s.v = e.dst WHERE s.v IS NULL GROUP BY e.graph_id, e.dst)"""


def tree(edges: str, roots: str | int = 0, parent: str = "min") -> str:
    """(graph_id, v, level, parent) with the least (or largest) parent."""
    return f"""{reach(edges, roots)}
      SELECT b.graph_id, b.v, b.level, {parent}(p.v) AS parent FROM b
        LEFT JOIN (SELECT e.graph_id, e.dst, q.v, q.level FROM e JOIN b q ON q.graph_id = e.graph_id AND q.v = e.src) p
          ON p.graph_id = b.graph_id AND p.dst = b.v AND p.level = b.level - 1
      GROUP BY b.graph_id, b.v, b.level"""


def levels(edges: str, roots: str | int = 0) -> str:
    return f"{reach(edges, roots)} SELECT graph_id, level, count(*) AS vertices FROM b GROUP BY graph_id, level"


def reads(edges: str, n: str | int, owners: int, roots: str | int = 0) -> str:
    """One row per adjacency entry scanned, with what the measures need."""
    return f"""{reach(edges, roots)}, size AS (SELECT greatest(1, ceil(({n}) / {owners}.0))::BIGINT AS ns),
      x AS (SELECT b.graph_id, b.level, e.src, e.dst, t.level AS target,
              least(e.src // ns, {owners - 1}) AS source, least(e.dst // ns, {owners - 1}) AS owner
            FROM b JOIN e ON e.graph_id = b.graph_id AND e.src = b.v JOIN b t ON t.graph_id = e.graph_id AND t.v = e.dst, size)"""


def level_metrics(edges: str, n: str | int, owners: int = 4, batch: int = 16, roots: str | int = 0) -> str:
    return f"""{reads(edges, n, owners, roots)},
      channel AS (SELECT graph_id, level, sum(ceil(k / {batch}.0))::BIGINT AS batches FROM (
          SELECT graph_id, level, source, owner, count(*) AS k FROM x WHERE source <> owner GROUP BY ALL) GROUP BY ALL),
      m AS (SELECT graph_id, level, count(*) AS reads, count(*) FILTER (target = level + 1) AS survivors,
          count(DISTINCT dst) FILTER (target = level + 1) AS claims, count(*) FILTER (source = owner) AS local_reads,
          count(*) FILTER (source <> owner) AS remote_reads, count(*) FILTER (source <> owner AND target = level + 1) AS remote_checked,
          count(DISTINCT (source, dst)) FILTER (source <> owner) AS channel_rows,
          count(DISTINCT (source, dst)) FILTER (source <> owner AND target = level + 1) AS channel_rows_checked
        FROM x GROUP BY graph_id, level)
      SELECT graph_id, level, reads, survivors, claims, local_reads, remote_reads, remote_checked, channel_rows, channel_rows_checked,
        coalesce(batches, 0)::BIGINT AS channel_batches FROM m LEFT JOIN channel USING (graph_id, level)"""


def coverage(edges: str, roots: str | int = 0) -> str:
    return f"""{reach(edges, roots)} SELECT (SELECT count(*) FROM b) AS reached, (SELECT max(level) FROM b) AS depth, (SELECT count(*) FROM e) AS m,
      (SELECT count(*) FROM b JOIN e ON e.graph_id = b.graph_id AND e.src = b.v) AS m_a"""
