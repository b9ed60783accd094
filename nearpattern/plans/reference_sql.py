"""DuckDB SQL of patterns in self-join form, independent of the planner."""

from __future__ import annotations

from nearpattern.operators.knn import LETTERS
from nearpattern.plans.model import Domain, Edge, Either, Item, Mutual, Near, Pattern, Unlike, Var, Within
from nearpattern.sources.graph import KINDS, PREDICATES, TAG

LIST_LENGTH = 50


def tag(kind: str, expression: str) -> str:
    return f"({KINDS[kind] * TAG} + ({expression})::BIGINT)"


def _suffix(column: str) -> str:
    return f"regexp_extract({column}, '(\\d+)$', 1)::BIGINT"


def _event_vec() -> str:
    return "json_extract(props, '$.k')::BIGINT"


def _ranked(table: str, column: str) -> str:
    return f"(SELECT {column}, dense_rank() OVER (ORDER BY {column}) AS key FROM (SELECT DISTINCT {column} FROM {table}))"


NEXT_SQL = f"SELECT a, b FROM (SELECT {_event_vec()} AS a, lead({_event_vec()}) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events WHERE event_type IN ('view', 'purchase')) WHERE b IS NOT NULL AND a <> b"

#: Rows s, o of each predicate.
EDGE_SQL = {
    1: f"SELECT {tag('customer', 'o_custkey')} AS s, {tag('order', 'o_orderkey')} AS o FROM orders",
    2: f"SELECT DISTINCT {tag('order', 'l_orderkey')} AS s, {tag('part', 'l_partkey')} AS o FROM lineitem",
    3: f"SELECT DISTINCT {tag('order', 'l_orderkey')} AS s, {tag('supplier', 'l_suppkey')} AS o FROM lineitem",
    4: f"SELECT DISTINCT {tag('part', 'l_partkey')} AS s, {tag('supplier', 'l_suppkey')} AS o FROM lineitem",
    5: f"SELECT {tag('customer', 'c_custkey')} AS s, {tag('nation', 'c_nationkey')} AS o FROM customer UNION ALL SELECT {tag('supplier', 's_suppkey')}, {tag('nation', 's_nationkey')} FROM supplier",
    6: f"SELECT {tag('nation', 'n_nationkey')} AS s, {tag('region', 'n_regionkey')} AS o FROM nation",
    7: f"SELECT {tag('part', 'p_partkey')} AS s, {tag('vec', 'p_partkey % (SELECT count(*) FROM embeddings)')} AS o FROM part",
    **{PREDICATES[e]: f"SELECT DISTINCT {tag('user', 'user_id')} AS s, {tag('vec', _event_vec())} AS o FROM events WHERE event_type = '{e}'" for e in ("view", "click", "purchase", "signup", "error")},
    13: f"SELECT DISTINCT {tag('vec', 'a')} AS s, {tag('vec', 'b')} AS o FROM ({NEXT_SQL})",
    14: f"SELECT {tag('part', 'p_partkey')} AS s, {tag('brand', _suffix('p_brand'))} AS o FROM part",
    15: f"SELECT {tag('part', 'p_partkey')} AS s, {tag('type', 'key')} AS o FROM part JOIN {_ranked('part', 'p_type')} USING (p_type)",
    16: f"SELECT {tag('doc', 'doc_id')} AS s, {tag('lang', 'key')} AS o FROM documents JOIN {_ranked('documents', 'lang')} USING (lang)",
    17: f"SELECT {tag('doc', 'doc_id')} AS s, {tag('source', _suffix('source'))} AS o FROM documents",
    18: f"SELECT DISTINCT {tag('user', 'user_id')} AS s, {tag('customer', 'user_id')} AS o FROM events JOIN customer ON user_id = c_custkey",
    19: f"SELECT {tag('vec', 'vec_id')} AS s, {tag('label', 'label')} AS o FROM embeddings",
    20: f"SELECT {tag('doc', 'doc_id')} AS s, {tag('vec', 'doc_id % (SELECT count(*) FROM embeddings)')} AS o FROM documents",
}


def edges_sql(predicates: set[int] | None = None) -> str:
    return " UNION ALL ".join(f"SELECT s, {p}::BIGINT AS p, o FROM ({q})" for p, q in EDGE_SQL.items() if predicates is None or p in predicates)


def dictionary_sql() -> str:
    """kind, n, first, last, pairs: the constants of each kind."""
    plain = {"customer": ("customer", "c_custkey"), "order": ("orders", "o_orderkey"), "part": ("part", "p_partkey"), "supplier": ("supplier", "s_suppkey"), "nation": ("nation", "n_nationkey"), "region": ("region", "r_regionkey"), "vec": ("embeddings", "vec_id"), "doc": ("documents", "doc_id")}
    parts = [f"SELECT '{kind}' AS kind, {tag(kind, key)} AS node, {key}::VARCHAR AS natural_key FROM {name}" for kind, (name, key) in plain.items()]
    parts += [f"SELECT '{kind}', {tag(kind, key)}, {key}::VARCHAR FROM (SELECT DISTINCT {key} FROM {name})" for kind, name, key in (("user", "events", "user_id"), ("label", "embeddings", "label"))]
    parts += [f"SELECT '{kind}', {tag(kind, _suffix(column))}, {column} FROM (SELECT DISTINCT {column} FROM {name})" for kind, name, column in (("brand", "part", "p_brand"), ("source", "documents", "source"))]
    parts += [f"SELECT '{kind}', {tag(kind, 'key')}, {column} FROM {_ranked(name, column)} WHERE {column} IS NOT NULL" for kind, name, column in (("lang", "documents", "lang"), ("type", "part", "p_type"))]
    return f"SELECT kind, count(*) AS n, min(node) AS first, max(node) AS last, count(DISTINCT (node, natural_key)) AS pairs FROM ({' UNION ALL '.join(parts)}) GROUP BY kind"


def _letters() -> str:
    parts = []
    for c in LETTERS:
        forms = [c] + [c.upper()] * (len(c.upper()) == 1)
        found = " + ".join(f"length(text) - length(replace(text, '{f}', ''))" for f in forms)
        parts.append(f"(({found}) * 10000 // greatest(length(text), 1))::DOUBLE")
    return "[" + ", ".join(parts) + "]"


PROFILE_SQL = f"SELECT doc_id, {_letters()} AS profile FROM documents WHERE text IS NOT NULL"


def _knn(source: str, key: str, distance: str, kind: str, k: int) -> str:
    return (
        f"SELECT {tag(kind, 'a_key')} AS u, rank, {tag(kind, 'b_key')} AS v, dist FROM (SELECT a.{key} AS a_key, b.{key} AS b_key, {distance} AS dist, "
        f"row_number() OVER (PARTITION BY a.{key} ORDER BY {distance}, b.{key}) AS rank FROM ({source}) a, ({source}) b WHERE a.{key} <> b.{key}) WHERE rank <= {k}"
    )


def near_sql(rel: str, k: int = LIST_LENGTH) -> str:
    """u, rank, v, dist of a neighbour relation."""
    if rel == "vec":
        return _knn("SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings", "vec_id", "list_distance(a.e, b.e)", "vec", k)
    if rel == "doc":
        return _knn(PROFILE_SQL, "doc_id", "list_distance(a.profile, b.profile)", "doc", k)
    if rel == "price":
        return _knn("SELECT p_partkey, p_retailprice FROM part", "p_partkey", "abs(a.p_retailprice - b.p_retailprice)", "part", k)
    if rel == "acct":
        return _knn("SELECT s_suppkey, s_acctbal FROM supplier", "s_suppkey", "abs(a.s_acctbal - b.s_acctbal)", "supplier", k)
    raise KeyError(rel)


_NUMBER_SQL = {"price": f"SELECT {tag('part', 'p_partkey')} AS u, p_retailprice AS x FROM part", "acct": f"SELECT {tag('supplier', 's_suppkey')} AS u, s_acctbal AS x FROM supplier", "balance": f"SELECT {tag('customer', 'c_custkey')} AS u, c_acctbal AS x FROM customer"}


def pattern_sql(pattern: Pattern) -> str:
    """SELECT DISTINCT over one table reference for each item; undirected clauses must be oriented first."""
    ctes: dict[str, str] = {}
    select = pattern_select(pattern, ctes)
    return f"{with_tables(ctes)} {select}"


def with_tables(ctes: dict[str, str]) -> str:
    return "WITH " + ", ".join(f"{name} AS MATERIALIZED ({sql})" for name, sql in ctes.items())


def pattern_select(pattern: Pattern, ctes: dict[str, str]) -> str:
    """The query of a pattern over named tables, which are added to ``ctes``."""
    items: list[Item] = []
    for i in pattern.items:
        if isinstance(i, Either):
            raise ValueError("orient the pattern first")
        items += [Near(i.x, i.k, i.y, i.rel), Near(i.y, i.k, i.x, i.rel)] if isinstance(i, Mutual) else [i]
    tables: list[str] = []
    tests: list[str] = []
    columns: dict[str, str] = {}

    def bind(term, expression: str) -> None:
        if not isinstance(term, Var):
            tests.append(f"{expression} = {term}")
        elif term.name in columns:
            tests.append(f"{expression} = {columns[term.name]}")
        else:
            columns[term.name] = expression

    for n, i in enumerate(items):
        t = f"t{n}"
        if isinstance(i, Edge):
            if isinstance(i.p, Var):
                ctes["all_edges"] = edges_sql()
                tables.append(f"all_edges {t}")
                for term, c in zip(i.terms, "spo"):
                    bind(term, f"{t}.{c}")
            else:
                ctes[f"edges_{i.p}"] = EDGE_SQL[i.p]
                tables.append(f"edges_{i.p} {t}")
                bind(i.s, f"{t}.s")
                bind(i.o, f"{t}.o")
        elif isinstance(i, Near):
            ctes[f"near_{i.rel}"] = near_sql(i.rel)
            tables.append(f"near_{i.rel} {t}")
            tests.append(f"{t}.rank <= {i.k}")
            bind(i.x, f"{t}.u")
            bind(i.y, f"{t}.v")
        elif isinstance(i, Within) and i.rel == "vec":
            ctes["vectors"] = f"SELECT {tag('vec', 'vec_id')} AS u, embedding::DOUBLE[] AS e FROM embeddings"
            tables += [f"vectors {t}", f"vectors {t}b"]
            tests.append(f"{t}.u <> {t}b.u AND list_distance({t}.e, {t}b.e) <= {i.d}")
            bind(i.x, f"{t}.u")
            bind(i.y, f"{t}b.u")
        elif isinstance(i, Within):
            ctes[f"number_{i.rel}"] = _NUMBER_SQL[i.rel]
            tables += [f"number_{i.rel} {t}", f"number_{i.rel} {t}b"]
            tests.append(f"{t}.u <> {t}b.u AND abs({t}.x - {t}b.x) <= {i.d}")
            bind(i.x, f"{t}.u")
            bind(i.y, f"{t}b.u")
        elif isinstance(i, Domain):
            raise ValueError("domains are added by the planner")
    for i in items:
        if isinstance(i, Unlike):
            tests.append(f"{columns[i.x.name]} <> {columns[i.y.name]}")
    head = ", ".join(f"{columns[v]} AS {v}" for v in pattern.head)
    where = f" WHERE {' AND '.join(tests)}" if tests else ""
    return f"SELECT DISTINCT {head} FROM {', '.join(tables)}{where}"


def instance_counts_sql(group: str, k: int = 50) -> str:
    """number and answers of every instance of a class."""
    from nearpattern.plans.workloads import families

    ctes: dict[str, str] = {}
    parts = []
    for f in families(group, k):
        select = pattern_select(f.pattern, ctes)
        names = ", ".join(("number", *f.parameters))
        rows = ", ".join(f"({', '.join(f'{x}::BIGINT' for x in v)})" for v in f.values)
        if f.parameters:
            on = " AND ".join(f"i.{c} = a.{c}" for c in f.parameters)
            parts.append(f"SELECT i.number AS number, count(a.{f.parameters[0]}) AS answers FROM (VALUES {rows}) i({names}) LEFT JOIN ({select}) a ON {on} GROUP BY i.number")
        else:
            parts.append(f"SELECT {f.values[0][0]}::BIGINT AS number, (SELECT count(*) FROM ({select})) AS answers")
    return f"{with_tables(ctes)} {' UNION ALL '.join(parts)}"
