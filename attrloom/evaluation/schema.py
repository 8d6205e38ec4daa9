"""The given tables' attributes as fixed values, for SQL text that is made without a session."""

from __future__ import annotations

from attrloom.sources.catalog import GOLD_RELATIONS

#: Relation, then attribute and type class.
ATTRIBUTES: dict[str, list[tuple[str, str]]] = {
    "region": [("r_regionkey", "int"), ("r_name", "text")],
    "nation": [("n_nationkey", "int"), ("n_name", "text"), ("n_regionkey", "int")],
    "customer": [("c_custkey", "int"), ("c_name", "text"), ("c_nationkey", "int"), ("c_acctbal", "real"), ("c_mktsegment", "text")],
    "supplier": [("s_suppkey", "int"), ("s_name", "text"), ("s_nationkey", "int"), ("s_acctbal", "real")],
    "part": [("p_partkey", "int"), ("p_name", "text"), ("p_brand", "text"), ("p_type", "text"), ("p_size", "int"), ("p_retailprice", "real")],
    "orders": [("o_orderkey", "int"), ("o_custkey", "int"), ("o_orderstatus", "text"), ("o_totalprice", "real"), ("o_orderdate", "time"), ("o_orderpriority", "text")],
    "lineitem": [("l_orderkey", "int"), ("l_partkey", "int"), ("l_suppkey", "int"), ("l_linenumber", "int"), ("l_quantity", "real"), ("l_extendedprice", "real"), ("l_discount", "real"), ("l_tax", "real"), ("l_returnflag", "text"), ("l_linestatus", "text"), ("l_shipdate", "time")],
    "events": [("event_id", "int"), ("ts", "time"), ("user_id", "int"), ("event_type", "text"), ("value", "real"), ("props", "text")],
    "documents": [("doc_id", "int"), ("text", "text"), ("lang", "text"), ("source", "text"), ("n_chars", "int")],
    "embeddings": [("vec_id", "int"), ("embedding", "nested"), ("label", "int")],
    "pages": [("page_id", "int"), ("url", "text"), ("html", "text")],
    "benchmark": [("item_id", "int"), ("text", "text")],
    "labels": [("doc_id", "int"), ("quality", "int"), ("toxic", "int")],
    "conversations": [("conv_id", "int"), ("turn", "int"), ("role", "text"), ("text", "text")],
}
POLICY = {"drop": ("text", "time"), "integral": ("text", "time", "int"), "all": ("text", "time", "int", "real")}


def value_cells(relations: list[str] = GOLD_RELATIONS, policy: str = "integral", accession: dict[str, str] | None = None) -> str:
    """SQL of ``(attr_id, value_key)``, all cells."""
    cell = {
        "int": "'int:' || CAST({0} AS VARCHAR)",
        "real": "'real:' || CAST(CAST({0} AS DECIMAL(28,6)) AS VARCHAR)",
        "time": "'time:' || strftime({0}, '%Y-%m-%d %H:%M:%S')",
        "text": "'text:' || CASE WHEN length(trim({0})) > 64 THEN md5(trim({0})) ELSE trim({0}) END",
    }
    out = []
    for r in relations:
        for a, c in ATTRIBUTES[r]:
            x = f"{r}.{a}"
            if accession and x in accession:
                out.append(f"SELECT '{x}' AS attr_id, '{accession[x]}:' || CAST({a} AS VARCHAR) AS value_key FROM {r}")
            elif c in POLICY[policy]:
                out.append(f"SELECT '{x}' AS attr_id, {cell[c].format(a)} AS value_key FROM {r}")
    return " UNION ALL ".join(out)


def index_sql(**how) -> str:
    return f"SELECT attr_id, value_key, count(*) AS freq FROM ({value_cells(**how)}) WHERE value_key IS NOT NULL GROUP BY ALL"


def attribute_rows(relations: list[str]) -> str:
    """SQL VALUES of ``(attr_id, relation, attribute, type_class)``."""
    rows = [f"('{r}.{a}', '{r}', '{a}', '{c}')" for r in relations for a, c in ATTRIBUTES[r]]
    return f"(VALUES {', '.join(rows)}) AS t(attr_id, relation, attribute, type_class)"


def measured_rows(relations: list[str]) -> str:
    """SQL of ``(attr_id, relation, attribute, type_class, n_cells)``: attributes with how many rows hold them."""
    out = []
    for r in relations:
        cells = [f"{{'attr_id': '{r}.{a}', 'relation': '{r}', 'attribute': '{a}', 'type_class': '{c}', 'n_cells': count({a})}}" for a, c in ATTRIBUTES[r]]
        out.append(f"SELECT unnest(cells, recursive := true) FROM (SELECT [{', '.join(cells)}] AS cells FROM {r})")
    return f"({' UNION ALL '.join(out)})"


TOKENS = "list_distinct(list_filter(list_concat(string_split_regex(lower({0}), '\\s+'), string_split_regex(lower({0}), '[^a-z0-9]+')), lambda t: t <> ''))"


def keyword_values_sql(relations: list[str] = GOLD_RELATIONS) -> str:
    out = [f"SELECT '{r}.{a}' AS attr_id, {a} AS value FROM {r}" for r in relations for a, c in ATTRIBUTES[r] if c == "text"]
    return f"SELECT DISTINCT attr_id, value FROM ({' UNION ALL '.join(out)}) WHERE trim(value) <> ''"


def labels_sql(relations: list[str] = GOLD_RELATIONS) -> str:
    rows = [f"('{r}', '{r}')" for r in relations] + [f"('{r}.{a}', '{a}')" for r in relations for a, _ in ATTRIBUTES[r]]
    return f"SELECT * FROM (VALUES {', '.join(rows)}) AS l(attr_id, value)"


def propagation_sql(iterations: int = 3, normalizer: str = "symmetric", **how) -> str:
    """Rounds of label propagation over the whole attribute-value graph, without signatures."""
    both = "a.cont + v.cont"
    if normalizer == "symmetric":
        norm_a = f"1.0 * any_value(a.inj) + sum({both}) + 0.01"
        norm_v = f"sum({both}) + 0.01"
    else:
        norm_a = "1.0 * any_value(a.inj) + any_value(a.cont) * count(*) + 0.01"
        norm_v = "any_value(v.cont) * count(*) + 0.01"
    ctes = [
        f"ix AS MATERIALIZED ({index_sql(**how)})",
        "e AS MATERIALIZED (SELECT attr_id, value_key, count(*) OVER (PARTITION BY value_key) AS d FROM ix QUALIFY d >= 2)",
        "da AS (SELECT attr_id, ln(count(*)) AS h FROM e GROUP BY attr_id)",
        "ca AS (SELECT attr_id, h, ln(2.0) / ln(2.0 + exp(h)) AS c FROM da)",
        "a AS MATERIALIZED (SELECT attr_id, c / greatest(c + (1 - c) * sqrt(h), 1.0) AS cont, (1 - c) * sqrt(h) / greatest(c + (1 - c) * sqrt(h), 1.0) AS inj FROM ca)",
        "v AS MATERIALIZED (SELECT value_key, ln(2.0) / ln(2.0 + any_value(d)) AS cont FROM e GROUP BY value_key)",
        f"na AS MATERIALIZED (SELECT attr_id, any_value(a.inj) AS inj, 1 - any_value(a.cont) - any_value(a.inj) AS give_up, {norm_a} AS norm FROM e JOIN a USING (attr_id) JOIN v USING (value_key) GROUP BY attr_id)",
        f"nv AS MATERIALIZED (SELECT value_key, 1 - any_value(v.cont) AS give_up, {norm_v} AS norm FROM e JOIN a USING (attr_id) JOIN v USING (value_key) GROUP BY value_key)",
        f"w AS MATERIALIZED (SELECT e.attr_id, e.value_key, {both} AS x FROM e JOIN a USING (attr_id) JOIN v USING (value_key))",
        "a0 AS (SELECT attr_id, attr_id AS label, 1.0::DOUBLE AS s FROM a)",
        "v0 AS (SELECT value_key, ''::VARCHAR AS label, 0.0::DOUBLE AS s FROM v WHERE false)",
    ]
    for i in range(1, iterations + 1):
        ctes.append(
            f"a{i} AS MATERIALIZED (SELECT attr_id, label, sum(s) / any_value(norm) AS s FROM (SELECT w.attr_id, label, x * s AS s FROM w JOIN v{i - 1} USING (value_key) "
            f"UNION ALL SELECT attr_id, attr_id, inj FROM na UNION ALL SELECT attr_id, '(none)', 0.01 * give_up FROM na) JOIN na USING (attr_id) GROUP BY attr_id, label)"
        )
        if i < iterations:
            ctes.append(
                f"v{i} AS MATERIALIZED (SELECT value_key, label, sum(s) / any_value(norm) AS s FROM (SELECT w.value_key, label, x * s AS s FROM w JOIN a{i - 1} USING (attr_id) "
                f"UNION ALL SELECT value_key, '(none)', 0.01 * give_up FROM nv) JOIN nv USING (value_key) GROUP BY value_key, label)"
            )
    return f"WITH {', '.join(ctes)} SELECT attr_id AS node_id, label, s AS score FROM a{iterations} WHERE s > 0"


def metadata_sql(relations: list[str] = GOLD_RELATIONS, held: bool = False) -> str:
    """The metadata score of all pairs of attributes of different relations; with ``held`` of those that hold a value."""
    rows = f"{measured_rows(relations)} WHERE n_cells > 0" if held else attribute_rows(relations)
    grams = "CASE WHEN length({0}) < 3 THEN [{0}] ELSE list_distinct([{0}[i:i+2] for i in range(1, length({0}) - 1)]) END"
    dice = "2.0 * len(list_intersect({0}, {1})) / (len({0}) + len({1}))"
    return f"""
WITH t AS {"MATERIALIZED " if held else ""}(SELECT attr_id, relation, regexp_replace(lower(attribute), '^[a-z]{{1,2}}_', '') AS name, type_class FROM {rows}),
g AS (SELECT *, {grams.format('name')} AS ng, {grams.format('relation')} AS rg FROM t),
p AS (
  SELECT a.attr_id AS x, b.attr_id AS y, a.relation AS rx, b.relation AS ry, a.type_class AS tx, b.type_class AS ty,
         round(({dice.format('a.ng', 'b.ng')} + 1.0 - levenshtein(a.name, b.name) / greatest(length(a.name), length(b.name), 1)) / 2, 9) AS name_sim,
         round(coalesce(list_max([n for n in range(1, length(a.name) + 1) if len([i for i in range(1, length(a.name) - n + 2) if contains(b.name, a.name[i:i+n-1])]) > 0]), 0)
               / greatest(length(a.name), length(b.name), 1), 9) AS sub_sim,
         {dice.format('a.rg', 'b.rg')} AS parent
  FROM g a JOIN g b ON a.attr_id < b.attr_id AND a.relation <> b.relation),
s AS (SELECT rx, ry, avg(m) AS siblings FROM (SELECT rx, ry, x, max(name_sim) AS m FROM p GROUP BY ALL) GROUP BY ALL)
SELECT x AS new_attr, y AS old_attr, 'meta' AS matcher,
       round(greatest(0.0, least(1.0, 0.45 * name_sim + 0.2 * sub_sim + 0.15 * (parent + siblings) / 2
         + 0.2 * CASE WHEN tx = ty THEN 1.0 WHEN tx IN ('int', 'real') AND ty IN ('int', 'real') THEN 0.5 ELSE 0.0 END))::DOUBLE, 6) AS confidence
FROM p JOIN s USING (rx, ry)"""
