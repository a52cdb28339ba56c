"""DuckDB SQL of the derived frames, as named common table expressions put together on demand."""

from __future__ import annotations

import re

RELATIONS = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW", "F", "O", "P", "A", "N", "R")
PASSES = 30
Z = ("n", "e", "o", "a", "c", "b1", "b2", "s1", "s8", "sbar")


def keyed(*parts: str) -> str:
    return f"md5(concat_ws('|', {', '.join(parts)}))"


def uniform(*parts: str) -> str:
    return f"(CAST('0x' || substr({keyed(*parts)}, 1, 8) AS BIGINT) / 4294967296.0::DOUBLE)"


def _category(column: str, mapping: dict[str, str]) -> str:
    return "CASE " + " ".join(f"WHEN {column} = '{k}' THEN '{v}'" for k, v in mapping.items()) + " ELSE 'other' END"


PARTS = {
    "item_key": "SELECT i AS item_id, ['n','e','o','a','c'][1 + i % 5] AS scale, CASE WHEN (i // 5) % 2 = 1 THEN -1 ELSE 1 END AS direction FROM range(80) t(i)",
    "responses": "SELECT o_custkey AS person_id, CAST(l_partkey % 80 AS INTEGER) AS item_id, avg(CAST(CAST(floor(l_quantity - 1) AS INTEGER) % 5 + 1 AS DOUBLE)) AS response FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2",
    "scores": "SELECT person_id, " + ", ".join(f"(avg(v) FILTER (WHERE scale = '{s}') - 1) / 4.0::DOUBLE * 100 AS {s}" for s in "neoac") + ", count(*) AS items_answered FROM (SELECT person_id, scale, CASE WHEN direction < 0 THEN 6 - response ELSE response END AS v FROM responses JOIN item_key USING (item_id)) GROUP BY 1",
    "crecords": "SELECT o_custkey AS person_id, o_orderdate AS start_ts, p_type AS app, abs(date_diff('minute', o_orderdate, l_shipdate))::DOUBLE AS minutes, " + _category("p_type", {"SMALL": "game", "MEDIUM": "game", "LARGE": "social", "ECONOMY": "video", "STANDARD": "video"}) + " AS category FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey",
    "urecords": "SELECT event_id, user_id AS person_id, ts AS start_ts, event_type AS app, value AS minutes, " + _category("event_type", {"click": "game", "purchase": "social", "view": "video"}) + " AS category FROM events",
    "cminutes": "SELECT person_id, " + ", ".join(f"coalesce(sum(minutes) FILTER (WHERE category = '{c}'), 0) AS b{k}" for k, c in enumerate(("game", "social", "video"), 1)) + " FROM crecords GROUP BY 1",
    "uminutes": "SELECT person_id, " + ", ".join(f"coalesce(sum(minutes) FILTER (WHERE category = '{c}'), 0) AS b{k}" for k, c in enumerate(("game", "social", "video"), 1)) + " FROM urecords GROUP BY 1",
    "people": "SELECT c_custkey AS person_id FROM customer",
    "tagged": "SELECT l_partkey, o_custkey, o_orderdate, l_orderkey, l_linenumber, unnest([o_orderpriority, o_orderstatus, l_returnflag]) AS relation FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "handoffs": "SELECT relation, o_custkey AS src, lag(o_custkey) OVER (PARTITION BY l_partkey, relation ORDER BY o_orderdate, l_orderkey, l_linenumber) AS dst FROM tagged",
    "counted": "SELECT relation, src, dst, count(*) AS weight FROM handoffs WHERE dst IS NOT NULL AND src <> dst AND dst IN (SELECT person_id FROM people) GROUP BY 1, 2, 3",
    "ranked_edges": "SELECT *, row_number() OVER (PARTITION BY relation, src ORDER BY weight DESC, (dst * 7919 + src * 104729) % 1000003, dst) AS position FROM counted",
    "edges": "SELECT relation, src, dst, weight, CAST(position AS INTEGER) AS position FROM ranked_edges WHERE position <= 5 + src % 4",
    "outs": "SELECT relation, src, count(*) AS o FROM edges GROUP BY 1, 2",
    "relations": "SELECT unnest([" + ", ".join(f"'{r}'" for r in RELATIONS) + "]) AS relation",
    "cohort": "SELECT relation, person_id, (SELECT count(*) FROM people) AS n FROM people, relations",
    "rank0": "SELECT relation, person_id, 1.0::DOUBLE / n AS rank FROM cohort",
    "degrees": "SELECT c.relation, c.person_id, coalesce(d.degree, 0) AS degree FROM cohort c LEFT JOIN (SELECT relation, dst AS person_id, count(*) AS degree FROM edges GROUP BY 1, 2) d USING (relation, person_id)",
    "demographics": "SELECT c_custkey AS person_id, c_acctbal AS gpa, (c_mktsegment = 'HOUSEHOLD')::INT::DOUBLE AS gender, r_name AS ethnicity, " + ", ".join(f"(r_regionkey = {k})::INT::DOUBLE AS ethnicity_{k}" for k in range(5)) + " FROM customer LEFT JOIN nation ON c_nationkey = n_nationkey LEFT JOIN region ON n_regionkey = r_regionkey",
    "wide_ranks": "SELECT person_id, " + ", ".join(f"max(rank) FILTER (WHERE relation = '{r}') AS s{k}" for k, r in enumerate(RELATIONS, 1)) + f" FROM rank{PASSES} GROUP BY 1",
    "matrix": "SELECT person_id, " + ", ".join(f"coalesce({c}, 0) AS {c}" for c in ("n", "e", "o", "a", "c", "b1", "b2", "b3", *(f"s{k}" for k in range(1, 12)))) + " FROM people LEFT JOIN scores USING (person_id) LEFT JOIN cminutes USING (person_id) LEFT JOIN wide_ranks USING (person_id)",
    "matrix2": "SELECT *, (" + " + ".join(f"s{k}" for k in range(1, 12)) + ") / 11 AS sbar FROM matrix",
    "zmatrix": "SELECT person_id, " + ", ".join(f"({c} - avg({c}) OVER ()) / nullif(stddev_pop({c}) OVER (), 0) AS {c}" for c in Z) + " FROM matrix2",
    "plant": "SELECT person_id, round(n - 0.5 * e * o + 0.6 * s1 * b1 + 0.5 * h1, 7) AS k1, round(abs(n) + 0.8 * sbar - 0.4 * e + 0.5 * h2, 7) AS k2, round(greatest(b1, 0) + n * c + 0.5 * s8 + 0.3 * h3, 7) AS k3, round(1.5 * n - a + 0.2 * h4, 7) AS k4, round(b1 * b2 + abs(sbar) + 0.3 * h5, 7) AS k5 FROM (SELECT *, " + ", ".join(f"sqrt(12.0) * ({uniform('42', str(k), 'person_id')} - 0.5) AS h{k}" for k in range(1, 6)) + " FROM zmatrix)",
    "outcomes": "SELECT person_id, " + ", ".join(f"(row_number() OVER (ORDER BY k{k} DESC, person_id) <= floor(count(*) OVER () * {c} / 490.0))::INT AS m{k}" for k, c in enumerate((68, 36, 14, 11, 16), 1)) + " FROM plant",
    "nulls": "SELECT person_id, " + ", ".join(f"(row_number() OVER (ORDER BY {uniform('7', chr(39) + 'null' + chr(39), str(k), 'person_id')}, person_id) <= floor(count(*) OVER () * {c} / 490.0))::INT AS m_obs{k}" for k, c in enumerate((68, 36, 14, 11, 16), 1)) + " FROM people",
}
for _k in range(1, PASSES + 1):
    PARTS[f"rank{_k}"] = f"SELECT r.relation, r.person_id, 0.15::DOUBLE / r.n + 0.85 * coalesce(g.got, 0) AS rank FROM cohort r LEFT JOIN (SELECT e.relation, e.dst AS person_id, sum(p.rank / o.o) AS got FROM edges e JOIN outs o USING (relation, src) JOIN rank{_k - 1} p ON p.relation = e.relation AND p.person_id = e.src GROUP BY 1, 2) g USING (relation, person_id)"
    PARTS[f"drank{_k}"] = f"SELECT r.relation, r.person_id, 0.15::DOUBLE / r.n + 0.85 * (coalesce(g.got, 0) + i.idle / r.n) AS rank FROM cohort r LEFT JOIN (SELECT e.relation, e.dst AS person_id, sum(p.rank / o.o) AS got FROM edges e JOIN outs o USING (relation, src) JOIN {'d' if _k > 1 else ''}rank{_k - 1} p ON p.relation = e.relation AND p.person_id = e.src GROUP BY 1, 2) g USING (relation, person_id) JOIN (SELECT p.relation, coalesce(sum(p.rank) FILTER (WHERE o.src IS NULL), 0) AS idle FROM {'d' if _k > 1 else ''}rank{_k - 1} p LEFT JOIN outs o ON o.relation = p.relation AND o.src = p.person_id GROUP BY 1) i USING (relation)"


def with_parts(body: str, extra: dict[str, str] | None = None) -> str:
    """``body`` with all common table expressions that it needs, in order."""
    parts = PARTS | (extra or {})
    order: list[str] = []

    def need(text: str) -> None:
        for name in dict.fromkeys(re.findall(r"[a-z_]+[0-9]*", text)):
            if name in parts and name not in order:
                need(parts[name])
                if name not in order:
                    order.append(name)

    need(body)
    return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({parts[n]})" for n in order) + "\n" + body if order else body
