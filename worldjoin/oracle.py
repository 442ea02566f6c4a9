"""SQL of the resolution steps for DuckDB: common table expressions, composed for each query."""

from __future__ import annotations

from worldjoin.functions.similarity import CLIENT_T1, CLIENT_T2, client_sim_sql, edit_ratio_sql, mean6_sql
from worldjoin.operators.synth import DEFAULT, ORDERS_SQL, duplicates_sql

_GRAMS = " UNION ALL ".join(
    f"SELECT instance_id, '{a}' AS a, CASE WHEN length({a}) < 3 THEN {a} ELSE substr({a}, i, 3) END AS g FROM inst, generate_series(1, 20) t(i) WHERE {a} IS NOT NULL AND i <= greatest(length({a}) - 2, 1)" for a in ("given", "family")
)

#: name -> (what it needs, SQL)
CTES: dict[str, tuple[tuple[str, ...], str]] = {
    "inst": ((), duplicates_sql(DEFAULT)),
    "ord": (("inst",), ORDERS_SQL),
    "keys": (("inst",), f"SELECT DISTINCT instance_id AS id, a || ':' || g AS key FROM ({_GRAMS})"),
    "cand": (("keys",), "SELECT DISTINCT x.id AS src, y.id AS dst FROM keys x JOIN keys y USING (key) WHERE x.id < y.id"),
    "sims": (("cand", "inst"), f"SELECT src, dst, {client_sim_sql()} AS sim FROM cand JOIN inst l ON l.instance_id = src JOIN inst r ON r.instance_id = dst"),
    "edges": (("sims",), f"SELECT src, dst, sim FROM sims WHERE sim > {CLIENT_T2} UNION ALL SELECT dst, src, sim FROM sims WHERE sim > {CLIENT_T2}"),
    "draw": (("inst",), "SELECT instance_id AS id, row_number() OVER (ORDER BY md5('7:' || instance_id), instance_id) AS n FROM inst"),
    "near": (("edges", "draw"), "SELECT id, n, coalesce((SELECT list(dst) FROM edges WHERE src = id), []) AS ds FROM draw"),
    "steps": (("near",), """SELECT CAST(0 AS BIGINT) AS n, CAST([] AS BIGINT[]) AS cs UNION ALL
      SELECT near.n, CASE WHEN len(list_intersect(steps.cs, near.ds)) = 0 THEN list_append(steps.cs, near.id) ELSE steps.cs END FROM steps JOIN near ON near.n = steps.n + 1"""),
    "cents": (("steps", "draw"), "SELECT c AS canopy_id, n AS rank FROM (SELECT unnest(cs) AS c FROM steps WHERE n = (SELECT max(n) FROM steps)) JOIN draw ON id = c"),
    "nearc": (("edges", "cents"), "SELECT src AS instance_id, canopy_id, rank, sim FROM edges JOIN cents ON dst = canopy_id WHERE src NOT IN (SELECT canopy_id FROM cents)"),
    "homes": (("nearc",), f"SELECT *, min(CASE WHEN sim > {CLIENT_T1} THEN rank END) OVER (PARTITION BY instance_id) AS home FROM nearc"),
    "mem": (("homes",), """SELECT canopy_id AS instance_id, canopy_id, 'core' AS role, CAST(1.0 AS DOUBLE) AS sim FROM cents UNION ALL
      SELECT instance_id, canopy_id, CASE WHEN home IS NULL THEN 'loose' ELSE 'core' END, sim FROM homes WHERE home IS NULL OR rank = home"""),
    "ar": (("mem",), "SELECT 'O:' || md5(array_to_string(cs, ',')) AS area_id, cs AS canopy_ids, instance_id FROM (SELECT instance_id, list_sort(list(DISTINCT canopy_id)) AS cs FROM mem WHERE role = 'loose' GROUP BY 1)"),
    "links": (("ar",), "SELECT DISTINCT a, b FROM (SELECT unnest(canopy_ids) AS a, canopy_ids FROM ar), unnest(canopy_ids) t(b)"),
    "reach": (("links",), "SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a"),
    "parts": (("reach", "mem"), "SELECT canopy_id, coalesce((SELECT min(b) FROM reach WHERE a = canopy_id), canopy_id) AS partition_id FROM (SELECT DISTINCT canopy_id FROM mem)"),
    "grp": (("parts", "ar", "mem"), """SELECT 'C:' || canopy_id AS group_id, 'core' AS kind, instance_id, partition_id FROM mem JOIN parts USING (canopy_id) WHERE role = 'core' UNION ALL
      SELECT area_id, 'area', instance_id, partition_id FROM ar JOIN parts ON canopy_id = canopy_ids[1]"""),
    "abs": (("mem", "ar"), f"SELECT 'absorb' AS kind, 'C:' || canopy_id AS left_group, area_id AS right_group, {mean6_sql('sim')} AS score FROM mem JOIN ar USING (instance_id) WHERE role = 'loose' GROUP BY canopy_id, area_id"),
    "det": (("links", "inst"), f"""SELECT 'detach' AS kind, least('C:' || a, 'C:' || b) AS left_group, greatest('C:' || a, 'C:' || b) AS right_group, round(1 - {client_sim_sql()}, 6) AS score
      FROM links JOIN inst l ON l.instance_id = a JOIN inst r ON r.instance_id = b WHERE a < b"""),
    "lits": (("abs", "det", "grp"), """SELECT partition_id, kind, left_group, right_group, least(greatest(CASE WHEN score < 0.5 THEN round(1 - score, 6) ELSE score END, 0.5), 0.999999) AS score, score < 0.5 AS negated
      FROM (SELECT * FROM abs UNION ALL SELECT * FROM det) JOIN (SELECT DISTINCT group_id AS left_group, partition_id FROM grp) USING (left_group)"""),
    "lit": (("lits",), "SELECT *, (kind = 'absorb') <> negated AS together, row_number() OVER (PARTITION BY partition_id ORDER BY score, kind, left_group, right_group) - 1 AS lit_id FROM lits"),
    "core": (("mem", "inst"), "SELECT 'C:' || canopy_id AS set_id, inst.* FROM mem JOIN inst USING (instance_id) WHERE role = 'core'"),
}


def _closure(names: tuple[str, ...], steps: dict) -> list[str]:
    out: list[str] = []

    def visit(n: str) -> None:
        for d in steps[n][0]:
            if d != n:
                visit(d)
        if n not in out:
            out.append(n)

    for n in names:
        visit(n)
    return out


def sql(select: str, *needs: str, more: dict[str, tuple[tuple[str, ...], str]] | None = None) -> str:
    """A query over the named steps, with all that they need in front; `more` adds steps or stands in for some."""
    steps = CTES | (more or {})
    return "WITH RECURSIVE " + ",\n".join(f"{n} AS ({steps[n][1]})" for n in _closure(needs, steps)) + f"\n{select}"


def generic_value(attr: str, kind: str, rows: str = "core", prefer: str = "") -> str:
    """CTE body: best value of one attribute for each set of `rows`: those meeting `prefer` (a condition on l.v), then by mean similarity, frequency, value."""
    first = f"CASE WHEN {prefer} THEN 0 ELSE 1 END, " if prefer else ""
    sim = edit_ratio_sql("l.v", "r.v") if kind == "string" else "CAST(l.v = r.v AS DOUBLE)"
    return f"""SELECT set_id, v FROM (SELECT l.set_id, l.v, row_number() OVER (PARTITION BY l.set_id ORDER BY {first}round(sum({sim} * (r.n - CASE WHEN l.v = r.v THEN 1 ELSE 0 END)) / max(s.size), 6) DESC, max(l.n) DESC, l.v) AS k
      FROM (SELECT set_id, {attr} AS v, count(*) AS n FROM {rows} WHERE {attr} IS NOT NULL GROUP BY ALL) l
      JOIN (SELECT set_id, {attr} AS v, count(*) AS n FROM {rows} WHERE {attr} IS NOT NULL GROUP BY ALL) r USING (set_id)
      JOIN (SELECT set_id, count(*) AS size FROM {rows} GROUP BY 1) s ON s.set_id = l.set_id GROUP BY l.set_id, l.v) WHERE k = 1"""
