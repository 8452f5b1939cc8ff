"""SQL of the workloads and measures, in pieces that named queries are put together from.

Everything is common-table expressions; a query is `with_(pieces) + SELECT`.
"""

from __future__ import annotations

from collections.abc import Iterable

from accordant.sources.planted import SYSTEMS, planted_sql
from accordant.sources.workloads import ORDERS, Workload


def with_(*pieces: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(pieces) + "\n"


def planted_pieces(w: Workload = ORDERS, systems: Iterable[int] = SYSTEMS, rho: int = 0) -> list[str]:
    return [f"key AS ({w.sql})", f"resp AS ({planted_sql(w.entities, systems, rho)})"]


def cells(resp: str = "resp") -> list[str]:
    return [
        f"systems AS (SELECT DISTINCT system_id FROM {resp})",
        f"""cells AS (SELECT doc_id, system_id, k, r, count(*) AS n FROM (
            SELECT coalesce(a.doc_id, b.doc_id) AS doc_id, coalesce(a.system_id, b.system_id) AS system_id, k, r
            FROM (SELECT doc_id, system_id, mention_id, entity_id AS k FROM key, systems) a
            FULL JOIN (SELECT doc_id, system_id, mention_id, entity_id AS r FROM {resp}) b
            ON a.doc_id = b.doc_id AND a.system_id = b.system_id AND a.mention_id = b.mention_id) GROUP BY ALL)""",
        "ks AS (SELECT doc_id, system_id, k, sum(n)::DOUBLE AS size FROM cells WHERE k IS NOT NULL GROUP BY ALL)",
        "rs AS (SELECT doc_id, system_id, r, sum(n)::DOUBLE AS size FROM cells WHERE r IS NOT NULL GROUP BY ALL)",
    ]


LINK = """link AS (SELECT doc_id, system_id, 'link' AS measure, coalesce(sum(n - 1) FILTER (k IS NOT NULL AND r IS NOT NULL), 0)::DOUBLE AS r_num,
    (coalesce(sum(n) FILTER (k IS NOT NULL), 0) - count(DISTINCT k))::DOUBLE AS r_den, coalesce(sum(n - 1) FILTER (k IS NOT NULL AND r IS NOT NULL), 0)::DOUBLE AS p_num,
    (coalesce(sum(n) FILTER (r IS NOT NULL), 0) - count(DISTINCT r))::DOUBLE AS p_den FROM cells GROUP BY ALL)"""

_SHARE = "(sum(CASE WHEN c.k IS NOT NULL AND c.r IS NOT NULL THEN n * n // {0}.size::BIGINT END)::DOUBLE + sum(CASE WHEN c.k IS NOT NULL AND c.r IS NOT NULL THEN n * n % {0}.size::BIGINT * 1000000000 // {0}.size::BIGINT END)::DOUBLE / 1e9)"

B3 = f"""b3 AS (SELECT c.doc_id, c.system_id, 'b3' AS measure, coalesce({_SHARE.format('ks')}, 0)::DOUBLE AS r_num,
    coalesce(sum(n) FILTER (c.k IS NOT NULL), 0)::DOUBLE AS r_den, coalesce({_SHARE.format('rs')}, 0)::DOUBLE AS p_num,
    coalesce(sum(n) FILTER (c.r IS NOT NULL), 0)::DOUBLE AS p_den FROM cells c LEFT JOIN ks USING (doc_id, system_id, k) LEFT JOIN rs USING (doc_id, system_id, r) GROUP BY ALL)"""


def ceafe(entities: int = 5) -> list[str]:
    """Gold entities one by one; the best sum for each set of response entities used."""
    return [
        "gain AS (SELECT doc_id, system_id, dense_rank() OVER (PARTITION BY doc_id, system_id ORDER BY k) AS i, (dense_rank() OVER (PARTITION BY doc_id, system_id ORDER BY r) - 1) AS j, 2 * n / (ks.size + rs.size) AS g FROM cells JOIN ks USING (doc_id, system_id, k) JOIN rs USING (doc_id, system_id, r))",
        f"""aligned AS (SELECT DISTINCT doc_id, system_id, 0 AS i, 0::BIGINT AS used, 0::DOUBLE AS v FROM cells UNION ALL
            SELECT doc_id, system_id, i + 1, used, max(v) FROM (
                SELECT doc_id, system_id, i, used, v FROM aligned WHERE i < {entities} UNION ALL
                SELECT a.doc_id, a.system_id, a.i, a.used | (1::BIGINT << g.j), a.v + g.g FROM aligned a JOIN gain g ON g.doc_id = a.doc_id AND g.system_id = a.system_id AND g.i = a.i + 1
                WHERE a.i < {entities} AND a.used & (1::BIGINT << g.j) = 0) GROUP BY doc_id, system_id, i, used)""",
        """ceafe AS (SELECT c.doc_id, c.system_id, 'ceafe' AS measure, phi AS r_num, nk::DOUBLE AS r_den, phi AS p_num, nr::DOUBLE AS p_den
            FROM (SELECT doc_id, system_id, count(DISTINCT k) AS nk, count(DISTINCT r) AS nr FROM cells GROUP BY ALL) c JOIN (SELECT doc_id, system_id, max(v) AS phi FROM aligned GROUP BY ALL) USING (doc_id, system_id))""",
    ]


ALL = "parts AS (SELECT * FROM link UNION ALL SELECT * FROM b3 UNION ALL SELECT * FROM ceafe)"


def ratio(num: str, den: str) -> str:
    return f"(CASE WHEN {den} > 0 THEN {num} / {den} ELSE 0 END)"


def f_of(r: str, p: str) -> str:
    return f"(CASE WHEN {r} + {p} > 0 THEN 2 * {r} * {p} / ({r} + {p}) ELSE 0 END)"


F_DOC = f_of(ratio("r_num", "r_den"), ratio("p_num", "p_den"))


def report(parts: str = "parts", by: str = "system_id") -> str:
    return f"""rep AS (SELECT *, {f_of('recall', 'precision')} AS f FROM (SELECT {by}, measure, {ratio('sum(r_num)', 'sum(r_den)')} AS recall, {ratio('sum(p_num)', 'sum(p_den)')} AS precision FROM {parts} GROUP BY {by}, measure))"""


REPORT_COLUMNS = "measure, round(recall, 6) AS recall, round(precision, 6) AS precision, round(f, 6) AS f"


def grown(groups: dict[int, Iterable[int]], theta: float = 0, up: int = 2, down: int = -1, weights: dict[int, int] | None = None, resp: str = "resp", steps: int = 0) -> list[str]:
    """`cons` (g, doc_id, mention_id, entity_id) and `log` (g, doc_id, it, c1, c2, score) of link growth for groups of systems."""
    rows = ", ".join(f"({g}, {s}, {(weights or {}).get(s, 1)})" for g, ss in groups.items() for s in ss)
    limit = f" AND it < {steps}" if steps else ""
    return [
        f"grp(g, system_id, weight) AS (VALUES {rows})",
        f"given AS (SELECT g, weight, r.* FROM {resp} r JOIN grp USING (system_id))",
        f"""st AS (SELECT DISTINCT g, doc_id, mention_id, mention_id AS cluster, 0 AS it, NULL::BIGINT AS c1, NULL::BIGINT AS c2, NULL::BIGINT AS score FROM given UNION ALL (
            WITH held AS (SELECT DISTINCT s.g, s.doc_id, s.cluster, v.system_id, v.entity_id, v.weight FROM st s JOIN given v ON v.g = s.g AND v.doc_id = s.doc_id AND v.mention_id = s.mention_id WHERE true{limit}),
            knows AS (SELECT DISTINCT g, doc_id, cluster, system_id, weight FROM held),
            met AS (SELECT DISTINCT a.g, a.doc_id, a.cluster AS c1, b.cluster AS c2, a.system_id, a.weight FROM held a JOIN held b ON a.g = b.g AND a.doc_id = b.doc_id AND a.system_id = b.system_id AND a.entity_id = b.entity_id AND a.cluster < b.cluster),
            pairs AS (SELECT g, doc_id, c1, c2, sum(weight) * {up - down} AS plus FROM met GROUP BY ALL),
            scored AS (SELECT p.g, p.doc_id, p.c1, p.c2, (any_value(plus) + {down} * sum(a.weight))::BIGINT AS score FROM pairs p JOIN knows a ON a.g = p.g AND a.doc_id = p.doc_id AND a.cluster = p.c1 JOIN knows b ON b.g = p.g AND b.doc_id = p.doc_id AND b.cluster = p.c2 AND b.system_id = a.system_id GROUP BY ALL),
            best AS (SELECT * FROM scored WHERE score > {theta} QUALIFY row_number() OVER (PARTITION BY g, doc_id ORDER BY score DESC, c1, c2) = 1)
            SELECT s.g, s.doc_id, s.mention_id, CASE WHEN s.cluster = b.c2 THEN b.c1 ELSE s.cluster END, s.it + 1, b.c1, b.c2, b.score FROM st s JOIN best b ON b.g = s.g AND b.doc_id = s.doc_id))""",
        "cons AS (SELECT g, doc_id, mention_id, arg_max(cluster, it) AS entity_id FROM st GROUP BY ALL)",
        "log AS (SELECT DISTINCT g, doc_id, it, c1, c2, score FROM st WHERE it > 0)",
        "ens AS (SELECT doc_id, g::INTEGER AS system_id, mention_id, entity_id FROM cons)",
    ]
