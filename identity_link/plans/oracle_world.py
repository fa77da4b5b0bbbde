"""The catalogue world as SQL common table expressions, for checking the engine on another one.

``with_world(names, query)`` prefixes a query with the expressions it needs, in their order of definition.
"""

from __future__ import annotations

import re

#: Weights of the frozen ranking model, in feature order; fixed so that two engines can score alike.
FROZEN = (1.2, 0.9, 0.1, 0.6, 0.5, 0.2, -0.3, 0.35, 0.02, 0.4, 0.08, 0.5)

CTES: dict[str, str] = {
    "named": "SELECT p_partkey AS account_id, p_name || ' ' || lower(p_type) AS name, p_name, lower(p_type) AS kind, lower(replace(p_brand, '#', '')) AS alias, p_size FROM part",
    "web_lines": "SELECT l_orderkey, l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus IN ('O', 'F')",
    "busy": "SELECT n.name, n.account_id, count(w.l_partkey) AS n_lines FROM named n LEFT JOIN web_lines w ON w.l_partkey = n.account_id GROUP BY n.name, n.account_id",
    "entities": """SELECT entity_id, name, authentic FROM (
        SELECT name, account_id AS authentic, dense_rank() OVER (ORDER BY name) - 1 AS entity_id, row_number() OVER (PARTITION BY name ORDER BY n_lines DESC, account_id) AS nth FROM busy) WHERE nth = 1""",
    "accounts": """SELECT n.account_id,
        CASE WHEN (n.account_id * 53 + 29) % 100 < 30 THEN replace(n.name, ' ', '')
             WHEN (n.account_id * 53 + 29) % 100 < 50 THEN replace(n.name, ' ', '') || n.p_size
             WHEN (n.account_id * 53 + 29) % 100 < 85 THEN split_part(n.p_name, ' ', 2) || n.p_size
             ELSE n.alias END AS handle,
        CASE WHEN (n.account_id * 37 + 11) % 100 < 79 THEN n.name
             WHEN (n.account_id * 37 + 11) % 100 < 83 THEN n.kind || ', ' || n.p_name
             WHEN (n.account_id * 37 + 11) % 100 < 87 THEN replace(n.name, ' ', '')
             WHEN (n.account_id * 37 + 11) % 100 < 91 THEN replace(n.name, ' ', '') || n.p_size
             WHEN (n.account_id * 37 + 11) % 100 < 97 THEN left(n.p_name, 1) || split_part(n.p_name, ' ', 2)
             ELSE n.alias END AS display_name,
        n.account_id = e.authentic AND e.entity_id % 3 = 0 AS verified,
        n.account_id = e.authentic AS is_authentic
        FROM named n JOIN entities e ON n.name = e.name WHERE NOT (n.account_id = e.authentic AND e.entity_id % 3 = 2)""",
    "mentions": "SELECT DISTINCT l_orderkey AS page_id, entity_id FROM web_lines JOIN entities ON l_partkey = authentic",
    "web_edges": "SELECT x.entity_id AS a, y.entity_id AS b, count(*) AS weight FROM mentions x JOIN mentions y ON x.page_id = y.page_id AND x.entity_id < y.entity_id GROUP BY x.entity_id, y.entity_id",
    "web_adj": "SELECT a AS entity_id, b AS neighbour_id, weight FROM web_edges UNION ALL SELECT b, a, weight FROM web_edges",
    "social_lines": "SELECT l_orderkey, l_partkey, l_linenumber FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus IN ('F', 'P')",
    "follows": """SELECT DISTINCT x.l_partkey AS src, y.l_partkey AS dst FROM social_lines x JOIN social_lines y ON x.l_orderkey = y.l_orderkey AND x.l_linenumber < y.l_linenumber
        JOIN accounts s ON s.account_id = x.l_partkey JOIN accounts d ON d.account_id = y.l_partkey
        WHERE x.l_partkey <> y.l_partkey AND (d.is_authentic OR (x.l_partkey * 31 + y.l_partkey * 17) % 3 = 0)""",
    "popularity": "SELECT a.account_id, count(f.src) AS indegree FROM accounts a LEFT JOIN follows f ON f.dst = a.account_id GROUP BY a.account_id",
    "truth": "SELECT entity_id AS query_id, CASE WHEN entity_id % 3 < 2 THEN authentic END AS account_id, CASE WHEN entity_id % 3 = 0 THEN 'V' ELSE 'E' END AS split FROM entities",
    "seeded": """SELECT t.query_id, t.account_id, 'E' AS split, n.hops FROM truth t JOIN (SELECT entity_id, min(hops)::INT AS hops FROM (
        SELECT neighbour_id AS entity_id, 1 AS hops FROM web_adj WHERE entity_id % 19 = 3
        UNION ALL SELECT y.neighbour_id, 2 FROM web_adj x JOIN web_adj y ON x.neighbour_id = y.entity_id WHERE x.entity_id % 19 = 3)
        WHERE entity_id % 19 <> 3 GROUP BY entity_id ORDER BY md5(entity_id::VARCHAR), entity_id LIMIT 627) n ON n.entity_id = t.query_id WHERE t.split <> 'V'""",
    "directions": """SELECT account_id, neighbour_id, bool_or(outward) AND bool_or(NOT outward) AS is_mutual FROM (
        SELECT src AS account_id, dst AS neighbour_id, true AS outward FROM follows UNION ALL SELECT dst, src, false FROM follows) GROUP BY account_id, neighbour_id""",
    "query_words": "SELECT DISTINCT entity_id AS query_id, name, unnest(string_split(name, ' ')) AS word FROM entities",
    "typed": """SELECT q.query_id, a.account_id, a.display_name,
        CASE WHEN a.display_name = q.name THEN 0 WHEN bool_and(contains(a.display_name, q.word)) THEN 1 ELSE 2 END AS name_type
        FROM query_words q CROSS JOIN accounts a GROUP BY q.query_id, q.name, a.account_id, a.display_name HAVING bool_or(contains(a.display_name, q.word))""",
    "kept_cooccurring": """SELECT t.query_id, t.account_id, t.name_type FROM typed t WHERE t.name_type = 0 OR NOT EXISTS (
        SELECT 1 FROM web_adj w JOIN entities e ON e.entity_id = w.neighbour_id WHERE w.entity_id = t.query_id AND e.name = t.display_name)""",
    "kept_corpus": "SELECT t.query_id, t.account_id, t.name_type FROM typed t WHERE t.name_type = 0 OR NOT EXISTS (SELECT 1 FROM entities e WHERE e.name = t.display_name)",
    "id_types": """SELECT k.query_id, k.account_id, CASE WHEN a.handle = replace(q.name, ' ', '') THEN 0 WHEN bool_and(contains(a.handle, q.word)) THEN 1 WHEN bool_or(contains(a.handle, q.word)) THEN 2 ELSE 3 END AS id_type
        FROM kept_corpus k JOIN accounts a ON a.account_id = k.account_id JOIN query_words q ON q.query_id = k.query_id GROUP BY k.query_id, k.account_id, a.handle, q.name""",
    "profiles": """SELECT d.account_id, t.query_id AS entity_id,
        coalesce(bool_or(t.name_type <= 1) FILTER (NOT is_mutual), false) AS uni_all, coalesce(bool_or(true) FILTER (NOT is_mutual), false) AS uni_some,
        coalesce(bool_or(t.name_type <= 1) FILTER (is_mutual), false) AS bi_all, coalesce(bool_or(true) FILTER (is_mutual), false) AS bi_some
        FROM directions d JOIN typed t ON t.account_id = d.neighbour_id GROUP BY d.account_id, t.query_id""",
    "relations": """SELECT k.query_id, k.account_id, sum(uni_all::INT)::BIGINT AS uni_all, sum(uni_some::INT)::BIGINT AS uni_some, sum(bi_all::INT)::BIGINT AS bi_all, sum(bi_some::INT)::BIGINT AS bi_some
        FROM kept_corpus k JOIN web_adj w ON w.entity_id = k.query_id JOIN profiles p ON p.account_id = k.account_id AND p.entity_id = w.neighbour_id GROUP BY k.query_id, k.account_id""",
    "features": """SELECT k.query_id, k.account_id, k.name_type,
        (k.name_type = 0)::INT::DOUBLE AS name_exact, (k.name_type = 1)::INT::DOUBLE AS name_all, (k.name_type = 2)::INT::DOUBLE AS name_some,
        (i.id_type = 0)::INT::DOUBLE AS id_exact, (i.id_type = 1)::INT::DOUBLE AS id_all, (i.id_type = 2)::INT::DOUBLE AS id_some, (i.id_type = 3)::INT::DOUBLE AS id_none,
        ln(1 + coalesce(r.uni_all, 0)) AS uni_all, ln(1 + coalesce(r.uni_some, 0)) AS uni_some, ln(1 + coalesce(r.bi_all, 0)) AS bi_all, ln(1 + coalesce(r.bi_some, 0)) AS bi_some,
        ln(1 + p.indegree) AS popularity, p.indegree
        FROM kept_corpus k JOIN id_types i USING (query_id, account_id) LEFT JOIN relations r USING (query_id, account_id) JOIN popularity p ON p.account_id = k.account_id""",
    "scored": "SELECT query_id, account_id, name_type, indegree, round("
    + " + ".join(f"({w} * {c})" for w, c in zip(FROZEN, "name_exact name_all name_some id_exact id_all id_some id_none uni_all uni_some bi_all bi_some popularity".split(), strict=True))
    + ", 9) AS score FROM features",
    "ranked": "SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, indegree DESC, account_id) AS rank FROM scored",
    "confidence": """SELECT query_id, max(CASE WHEN rank = 1 THEN account_id END) AS top_account_id,
        max(CASE WHEN rank = 1 THEN (name_type = 0)::INT END)::DOUBLE AS type_e, max(CASE WHEN rank = 1 THEN (name_type = 1)::INT END)::DOUBLE AS type_a, max(CASE WHEN rank = 1 THEN (name_type = 2)::INT END)::DOUBLE AS type_s,
        max(score) AS top1, avg(score) AS mean_score, stddev_pop(score) AS sd_score,
        CASE WHEN count(*) > 1 THEN max(score) - max(CASE WHEN rank = 2 THEN score END) ELSE 0 END AS gap
        FROM ranked GROUP BY query_id""",
    "folds": "SELECT query_id, account_id, ntile(5) OVER (ORDER BY md5(query_id::VARCHAR), query_id) - 1 AS fold FROM truth WHERE split = 'E'",
}


def with_world(query: str, extra: dict[str, str] | None = None) -> str:
    """The query behind the expressions that it and they refer to."""
    known = CTES | (extra or {})
    wanted: set[str] = set()

    def need(text: str) -> None:
        for name in known:
            if name not in wanted and re.search(rf"\b{name}\b", text):
                wanted.add(name)
                need(known[name])

    need(query)
    return "WITH " + ",\n".join(f"{name} AS ({sql})" for name, sql in known.items() if name in wanted) + "\n" + query
