"""SQL of the possible worlds for DuckDB: every sign vector of a part's literals is decoded, tested and ranked, and queries read the result.

The enumeration is exhaustive, so it fits parts of few literals (at scale factor 0.01 the largest has seven).
"""

from __future__ import annotations

from worldjoin.functions.similarity import mean6_sql
from worldjoin.operators.factors import DEFAULT_WEIGHTS, FEATURES, MATCH, MATCH_AGGS, TEXT, TEXT_AGGS
from worldjoin.oracle import generic_value, sql
from worldjoin.operators.synth import ORDERS_SQL, duplicates_sql

ENTITY = (("given", "string"), ("family", "string"), ("segment", "string"), ("country", "string"), ("balance", "double"))
#: What makes an area that is alone stranded, over the places of the cores that could absorb it.
STRANDED = {"none_alone": "bool_and(sc.n > 1)", "any2": "count(DISTINCT c.home) < count(*)", "all": "count(*) > 1 AND count(DISTINCT c.home) = 1", "off": "FALSE"}


def components(name: str, edges: str) -> dict[str, tuple[tuple[str, ...], str]]:
    """Steps from `edges` (partition_id, mask, left_group, right_group, joined) to the sets of each mask: <name>_sets."""
    n = name
    return {
        f"{n}_nodes": ((edges,), f"SELECT partition_id, mask, left_group AS g FROM {edges} UNION SELECT partition_id, mask, right_group FROM {edges}"),
        f"{n}_ties": ((edges,), f"SELECT partition_id, mask, left_group AS a, right_group AS b FROM {edges} WHERE joined UNION ALL SELECT partition_id, mask, right_group, left_group FROM {edges} WHERE joined"),
        f"{n}_hops": ((f"{n}_nodes", f"{n}_ties"), f"SELECT partition_id, mask, g AS a, g AS b FROM {n}_nodes UNION SELECT h.partition_id, h.mask, h.a, t.b FROM {n}_hops h JOIN {n}_ties t ON h.partition_id = t.partition_id AND h.mask = t.mask AND h.b = t.a"),
        f"{n}_homes": ((f"{n}_hops",), f"SELECT partition_id, mask, a AS g, min(b) AS home FROM {n}_hops GROUP BY ALL"),
        f"{n}_sets": ((f"{n}_homes",), f"SELECT partition_id, mask, home, list_sort(list(g)) AS group_ids, count(*) AS n, md5(array_to_string(list_sort(list(g)), '|')) AS set_id FROM {n}_homes GROUP BY partition_id, mask, home"),
        f"{n}_named": ((f"{n}_sets",), f"SELECT partition_id, mask, md5(string_agg(set_id, ',' ORDER BY set_id)) AS world FROM {n}_sets GROUP BY 1, 2"),
    }


def stranded(mode: str) -> str:
    return f"""SELECT DISTINCT partition_id, mask FROM (SELECT s.partition_id, s.mask, s.right_group FROM signs s
      JOIN s_homes a ON a.partition_id = s.partition_id AND a.mask = s.mask AND a.g = s.right_group JOIN s_sets sa ON sa.partition_id = a.partition_id AND sa.mask = a.mask AND sa.home = a.home AND sa.n = 1
      JOIN s_homes c ON c.partition_id = s.partition_id AND c.mask = s.mask AND c.g = s.left_group JOIN s_sets sc ON sc.partition_id = c.partition_id AND sc.mask = c.mask AND sc.home = c.home
      WHERE s.kind = 'absorb' GROUP BY ALL HAVING {STRANDED[mode]})"""


def world_steps(consistency: str = "strict", validity: str = "none_alone", k: int = 5) -> dict[str, tuple[tuple[str, ...], str]]:
    """Steps from literals to the k best worlds (w), their probabilities (wp) and those of sets (ep)."""
    one = "SELECT partition_id, mask, log_score, world FROM good JOIN s_named USING (partition_id, mask) WHERE consistent AND (partition_id, mask) NOT IN (SELECT (partition_id, mask) FROM odd)"
    if consistency == "closure":
        one = "SELECT partition_id, arg_max(mask, log_score) AS mask, max(log_score) AS log_score, world FROM good JOIN s_named USING (partition_id, mask) WHERE (partition_id, mask) NOT IN (SELECT (partition_id, mask) FROM odd) GROUP BY partition_id, world"
    return {
        "masks": (("lit",), "SELECT partition_id, unnest(range(CAST(p AS BIGINT))) AS mask FROM (SELECT partition_id, power(2, count(*)) AS p FROM lit GROUP BY 1)"),
        "signs": (("masks", "lit"), """SELECT partition_id, mask, lit_id, kind, left_group, right_group, score, flip, together <> flip AS joined FROM
          (SELECT *, (mask // CAST(power(2, lit_id) AS BIGINT)) % 2 = 1 AS flip FROM lit JOIN masks USING (partition_id))"""),
        **components("s", "signs"),
        "good": (("signs", "s_homes"), """SELECT s.partition_id, s.mask, sum(ln(score)) - sum(CASE WHEN flip THEN ln(score / (1 - score)) ELSE 0 END) AS log_score, bool_and(joined = (x.home = y.home)) AS consistent FROM signs s
          JOIN s_homes x ON x.partition_id = s.partition_id AND x.mask = s.mask AND x.g = left_group JOIN s_homes y ON y.partition_id = s.partition_id AND y.mask = s.mask AND y.g = right_group GROUP BY 1, 2"""),
        "odd": (("signs", "s_homes", "s_sets"), stranded(validity)),
        "best": (("good", "s_named", "odd"), f"SELECT *, row_number() OVER (PARTITION BY partition_id ORDER BY round(log_score, 9) DESC, world) AS world_rank FROM ({one})"),
        "w": (("best", "s_sets", "grp", "lit"), f"""SELECT partition_id, 0 AS clause_id, CAST(world_rank AS INT) AS world_rank, log_score, set_id, group_ids, mask FROM best JOIN s_sets USING (partition_id, mask) WHERE world_rank <= {k}
          UNION ALL SELECT partition_id, 0, 1, 0.0, md5(group_id), [group_id], NULL FROM (SELECT DISTINCT partition_id, group_id FROM grp) WHERE partition_id NOT IN (SELECT partition_id FROM lit)"""),
        "wl": (("w",), "SELECT DISTINCT partition_id, clause_id, world_rank, log_score AS log_value FROM w"),
        "wp": (("wl",), "SELECT *, exp(log_value - top) / sum(exp(log_value - top)) OVER (PARTITION BY partition_id) AS prob FROM (SELECT *, max(log_value) OVER (PARTITION BY partition_id) AS top FROM wl)"),
        "ep": (("w", "wp"), "SELECT partition_id, set_id, round(sum(prob), 9) AS prob FROM w JOIN wp USING (partition_id, clause_id, world_rank) GROUP BY 1, 2"),
        "setm": (("w", "grp"), "SELECT DISTINCT set_id, instance_id FROM (SELECT DISTINCT set_id, unnest(group_ids) AS group_id FROM w) JOIN grp USING (group_id)"),
        "srow": (("setm", "inst"), "SELECT set_id, inst.* FROM setm JOIN inst USING (instance_id)"),
        "ent": (("srow",), entities()),
        "sp": (("ep",), "SELECT set_id, max(prob) AS prob FROM ep GROUP BY 1"),
        "ans": (("ent", "sp"), "SELECT * FROM ent JOIN sp USING (set_id)"),
    }


def entities(prefer: dict[str, str] | None = None) -> str:
    """Canonical rows of the sets of `srow`, by the generic choice; prefer: per attribute a condition on v that comes first."""
    values = " ".join(f"LEFT JOIN ({generic_value(a, k, 'srow', (prefer or {}).get(a, ''))}) x_{a} ON x_{a}.set_id = s.set_id" for a, k in ENTITY)
    return f"SELECT s.set_id, s.size, {', '.join(f'x_{a}.v AS {a}' for a, _ in ENTITY)} FROM (SELECT set_id, CAST(count(*) AS INT) AS size FROM srow GROUP BY 1) s {values}"


#: One instance stands for the set: the latest added, the smallest id among equals.
BASIC = "SELECT set_id, CAST(size AS INT) AS size, e.given, e.family, e.segment, e.country, e.balance FROM (SELECT set_id, count(*) AS size, arg_max({'given': given, 'family': family, 'segment': segment, 'country': country, 'balance': balance}, [added, -instance_id]) AS e FROM srow GROUP BY 1)"


# factor model: unit TF-IDF maps of character pairs, features of pairs, aggregates, values

_GRAMS = lambda rows, id_: " UNION ALL ".join(
    f"SELECT DISTINCT {id_} AS id, '{a}' AS a, CASE WHEN length({a}) < 2 THEN {a} ELSE substr({a}, i, 2) END AS t FROM {rows}, generate_series(1, 24) g(i) WHERE {a} IS NOT NULL AND i <= greatest(length({a}) - 1, 1)" for a in TEXT
)


def unit_steps(name: str, rows: str, id_: str) -> dict[str, tuple[tuple[str, ...], str]]:
    """<name>: (id, a, t, u) of the rows' texts, weights from the instances."""
    return {
        f"{name}_t": ((rows,), _GRAMS(rows, id_)),
        f"{name}_w": ((f"{name}_t", "idf"), f"SELECT x.id, x.a, x.t, coalesce(w, 0) AS w FROM {name}_t x LEFT JOIN idf ON idf.a = x.a AND idf.t = x.t"),
        name: ((f"{name}_w",), f"SELECT id, a, t, coalesce(w / nullif(norm, 0), 0) AS u FROM {name}_w JOIN (SELECT id, a, sqrt(sum(w * w)) AS norm FROM {name}_w GROUP BY ALL) n USING (id, a)"),
    }


def pair_steps(name: str, pairs: str, unit: str, rows: str, id_: str) -> dict[str, tuple[tuple[str, ...], str]]:
    """<name>: pairs (g, a, b) with the ten pair features."""
    cos = ", ".join(f"coalesce(max(CASE WHEN k = '{a}' THEN c END), 0.0) AS cos_{a}" for a in TEXT)
    same = ", ".join(f"CAST(coalesce({'substr(l.given, 1, 1) = substr(r.given, 1, 1)' if a == 'initial' else f'l.{a} = r.{a}'}, FALSE) AS DOUBLE) AS same_{a}" for a in MATCH)
    return {
        f"{name}_c": ((pairs, unit), f"SELECT p.g, p.a, p.b, {cos} FROM {pairs} p LEFT JOIN (SELECT p.g, p.a, p.b, x.a AS k, round(sum(x.u * y.u), 6) AS c FROM {pairs} p JOIN {unit} x ON x.id = p.a JOIN {unit} y ON y.id = p.b AND y.a = x.a AND y.t = x.t GROUP BY ALL) q ON q.g IS NOT DISTINCT FROM p.g AND q.a = p.a AND q.b = p.b GROUP BY p.g, p.a, p.b"),
        name: ((f"{name}_c", rows), f"SELECT c.*, {same} FROM {name}_c c JOIN {rows} l ON l.{id_} = c.a JOIN {rows} r ON r.{id_} = c.b"),
    }


def feature_columns() -> str:
    cols = []
    for a in TEXT:
        c = f"cos_{a}"
        cols += [mean6_sql(c), f"max({c})", f"min({c})", mean6_sql(f"CAST({c} > 0.5 AS DOUBLE)")]
    for a in MATCH:
        m = f"avg(same_{a})"
        cols += [mean6_sql(f"same_{a}"), f"CAST({m} >= 0.5 AS DOUBLE)", f"CAST({m} > 0 AND {m} < 0.5 AS DOUBLE)"]
    assert len(cols) == len(TEXT) * len(TEXT_AGGS) + len(MATCH) * len(MATCH_AGGS)
    return ", ".join(f"{c} AS {f}" for c, f in zip(cols, FEATURES, strict=True))


def value_of(kind: str, weights: dict[str, float] = DEFAULT_WEIGHTS) -> str:
    terms = [f"CAST({w} AS DOUBLE) * {k[2:] if kind == 'a' else f'(1 - {k[2:]})'}" for k, w in weights.items() if k.startswith(kind + ":") and k[2:] in FEATURES]
    return f"round({' + '.join(terms)}, 9)"


_ZERO = ", ".join(f"coalesce({f}, 0.0) AS {f}" for f in FEATURES)


def factor_steps(rows: str) -> dict[str, tuple[tuple[str, ...], str]]:
    """aff: affinity features of the sets of `rows` (set_id, instance_id, ...)."""
    return {
        "idf": (("inst",), f"SELECT a, t, ln((SELECT CAST(count(*) AS DOUBLE) FROM inst) / count(*)) AS w FROM ({_GRAMS('inst', 'instance_id')}) GROUP BY a, t"),
        **unit_steps("unit", "inst", "instance_id"),
        "inner_pairs": ((rows,), f"SELECT x.set_id AS g, x.instance_id AS a, y.instance_id AS b FROM {rows} x JOIN {rows} y USING (set_id) WHERE x.instance_id < y.instance_id"),
        **pair_steps("inner_feats", "inner_pairs", "unit", "inst", "instance_id"),
        "aff": ((rows, "inner_feats"), f"SELECT set_id, size, {_ZERO} FROM (SELECT set_id, count(*) AS size FROM {rows} GROUP BY 1) LEFT JOIN (SELECT g AS set_id, {feature_columns()} FROM inner_feats GROUP BY g) USING (set_id)"),
    }


_APART = """SELECT DISTINCT l.partition_id, x.clause_id, x.world_rank, least(x.set_id, y.set_id) AS a, greatest(x.set_id, y.set_id) AS b FROM lit l
  JOIN wg x ON x.partition_id = l.partition_id AND x.g = l.left_group JOIN wg y ON y.partition_id = l.partition_id AND y.g = l.right_group AND y.world_rank = x.world_rank WHERE x.set_id <> y.set_id"""


def model_steps() -> dict[str, tuple[tuple[str, ...], str]]:
    """fac: every factor of every kept world; fp: probabilities of worlds under the model; fe: of sets."""
    latest = "SELECT ent.*, added FROM ent JOIN (SELECT set_id, max(added) AS added FROM srow GROUP BY 1) USING (set_id)"
    bias = DEFAULT_WEIGHTS["a:bias"]
    return world_steps() | factor_steps("srow") | {
        "wg": (("w",), "SELECT partition_id, clause_id, world_rank, set_id, unnest(group_ids) AS g FROM w"),
        "apart": (("lit", "wg"), _APART),
        "erow": (("ent", "srow"), latest),
        **unit_steps("eunit", "erow", "set_id"),
        "outer_pairs": (("apart",), "SELECT DISTINCT NULL AS g, a, b FROM apart"),
        **pair_steps("outer_feats", "outer_pairs", "eunit", "erow", "set_id"),
        "rep": (("outer_feats",), f"SELECT a, b, {feature_columns()} FROM outer_feats GROUP BY a, b"),
        "fac": (("w", "aff", "rep", "apart"), f"""SELECT partition_id, clause_id, world_rank, 'affinity' AS kind, set_id AS left_set, CAST(NULL AS VARCHAR) AS right_set, round({value_of('a')} + CAST({bias} AS DOUBLE) * CAST(size > 1 AS INT), 9) AS log_value FROM w JOIN aff USING (set_id)
          UNION ALL SELECT partition_id, clause_id, world_rank, 'repulsion', a, b, {value_of('r')} FROM apart JOIN rep USING (a, b)"""),
        "fl": (("fac",), "SELECT partition_id, clause_id, world_rank, round(sum(log_value), 9) AS log_value FROM fac GROUP BY ALL"),
        "fp": (("fl",), "SELECT *, exp(log_value - top) / sum(exp(log_value - top)) OVER (PARTITION BY partition_id) AS prob FROM (SELECT *, max(log_value) OVER (PARTITION BY partition_id) AS top FROM fl)"),
        "fe": (("w", "fp"), "SELECT set_id, max(prob) AS prob FROM (SELECT partition_id, set_id, round(sum(prob), 9) AS prob FROM w JOIN fp USING (partition_id, clause_id, world_rank) GROUP BY 1, 2) GROUP BY 1"),
    }


#: Answers with search estimates, and with the model's probabilities.
WORLDS = world_steps()
MODEL = model_steps() | {"sp": (("fe",), "SELECT * FROM fe")}
CORES = factor_steps("core")
#: Only instances that a chosen order refers to are resolved.
JOINED_FIRST = MODEL | {
    "inst0": ((), duplicates_sql()),
    "ord": (("inst0",), ORDERS_SQL.replace("FROM inst GROUP", "FROM inst0 GROUP")),
    "inst": (("inst0", "ord"), "SELECT * FROM inst0 WHERE instance_id IN (SELECT instance_id FROM ord WHERE o_orderpriority = '1-URGENT')"),
}


def worlds_sql(consistency: str = "strict", validity: str = "none_alone", k: int = 5) -> str:
    return sql("SELECT partition_id, clause_id, world_rank, round(log_score, 6) AS log_score, TRUE AS exact, set_id, group_ids FROM w", "w", more=world_steps(consistency, validity, k))


def answers_sql(where: str, tail: str = "", more: dict | None = None) -> str:
    """Entities that a condition on `ans` admits, with the columns of the unjoined queries."""
    return sql(f"SELECT set_id, size, given, family, segment, country, balance, prob, TRUE AS exact FROM ans WHERE {where} {tail}", "ans", "setm", "inst", more=more or MODEL)


def joined_sql(where: str, columns: str = "set_id, o_orderkey, family, prob", more: dict | None = None) -> str:
    """Entities with each order that refers to a member."""
    return sql(f"SELECT DISTINCT {columns}, TRUE AS exact FROM (SELECT ans.*, o.* FROM ans JOIN setm USING (set_id) JOIN ord o USING (instance_id)) WHERE {where}", "ans", "setm", "ord", more=more or MODEL)


def has_member(condition: str) -> str:
    """Some raw member of the set meets the condition."""
    return f"set_id IN (SELECT set_id FROM setm JOIN inst USING (instance_id) WHERE {condition})"


def placement_sql(answers: str, by_size: bool, more: dict | None = None, *needs: str) -> str:
    """Correct, missing and wrong instances of the answered sets; an answer stands for the true entity of most of its members."""
    size, group = ("true_size AS size, ", "GROUP BY 1") if by_size else ("", "")
    return sql(f"""SELECT *, round(correct / (correct + missing + wrong), 6) AS correct_share, round(missing / (correct + missing + wrong), 6) AS missing_share, round(wrong / (correct + missing + wrong), 6) AS wrong_share FROM
      (SELECT {size}CAST(sum(n) AS BIGINT) AS correct, CAST(sum(true_size - n) AS BIGINT) AS missing, CAST(sum(held - n) AS BIGINT) AS wrong FROM
       (SELECT set_id, truth_id, count(*) AS n, row_number() OVER (PARTITION BY set_id ORDER BY count(*) DESC, truth_id) AS r FROM a JOIN inst USING (instance_id) GROUP BY 1, 2)
       JOIN (SELECT truth_id, count(*) AS true_size FROM inst GROUP BY 1) USING (truth_id) JOIN (SELECT set_id, count(*) AS held FROM a GROUP BY 1) USING (set_id) WHERE r = 1 {group})""", "a", "inst", more=(more or MODEL) | {"a": (needs, answers)})
