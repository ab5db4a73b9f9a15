"""Oracle SQL (DuckDB dialect) for the registered queries, built from the tree definitions."""

from __future__ import annotations

from itertools import combinations

from treecorr.functions.patterns import Pattern
from treecorr.plans.workloads import planted_sql
from treecorr.sources.trees import leaves_sql

_SPLIT = r"list_filter(string_split_regex(lower({v}), '[^\p{{L}}\p{{N}}]+'), lambda w: w <> '')"


def words(v: str = "value") -> str:
    return _SPLIT.format(v=v)


def terms(v: str = "value") -> str:
    return f"list_distinct({words(v)})"


def xl(c: str) -> str:
    return f"(CASE WHEN {c} > 0 THEN ({c}) * log2({c}) ELSE 0 END)"


def index(tree: str, unit: str = "instance_term") -> str:
    cut = words() if unit == "token" else terms()
    return f"(SELECT entity, dewey, CAST(string_split(dewey, ',') AS BIGINT[]) AS code, path, {cut} AS terms FROM {leaves_sql(tree)})"


def path_terms(tree: str, unit: str = "instance_term") -> str:
    return f"(SELECT path, term, count(*) AS freq FROM (SELECT path, unnest(terms) AS term FROM {index(tree, unit)}) GROUP BY ALL)"


def collective(tree: str, unit: str = "instance_term") -> str:
    return f"(SELECT path, CAST(sum(freq) AS BIGINT) AS n_occ, count(*) AS n_terms, log2(sum(freq)) - sum({xl('freq')}) / sum(freq) AS entropy FROM {path_terms(tree, unit)} GROUP BY path)"


def kinds(tree: str, eps: float) -> str:
    return f"""(SELECT path, CASE WHEN mean_terms <= 2 AND mid < greatest({eps} * n, 2) THEN 'key_like' WHEN n_terms <= 30 AND low >= 0.1 * n THEN 'frequent_only' ELSE 'normal' END AS kind, n, low, high, n_terms
FROM (SELECT path, count(*) AS n, avg(len(terms)) AS mean_terms FROM {index(tree)} GROUP BY path)
JOIN (SELECT path, min(freq) AS low, quantile_cont(freq, 0.5) AS mid, max(freq) AS high, count(*) AS n_terms FROM {path_terms(tree)} GROUP BY path) USING (path))"""


def kept(tree: str, eps: float, upper: bool = True) -> str:
    high = f" AND freq <= (1 - {eps}) * n" if upper else ""
    return f"""(SELECT path, term, freq FROM (SELECT *, freq >= {eps} * n{high} AS inside, bool_or(freq >= {eps} * n{high}) OVER (PARTITION BY path) AS filled
FROM {path_terms(tree)} JOIN (SELECT path, kind, n FROM {kinds(tree, eps)}) USING (path)) WHERE kind <> 'normal' OR inside OR NOT filled)"""


def pruned(tree: str, eps: float, upper: bool = True) -> str:
    if eps <= 0:
        return index(tree)
    return f"(SELECT entity, dewey, code, path, list_filter(terms, lambda w: list_contains(kept, w)) AS terms FROM {index(tree)} JOIN (SELECT path, list(term) AS kept FROM {kept(tree, eps, upper)} GROUP BY path) USING (path))"


def subset_counts(tree: str, patterns: list[Pattern], eps: float = 0.0, occurrence: bool = False, only: str = "", upper: bool = True) -> str:
    """CTEs ending in ``counts``: pattern, w1..wn, n_inst, c_S.  The instances come from plain self-joins."""
    n = patterns[0].size
    pairs = list(combinations(range(n), 2))
    rows = ", ".join("('" + "', '".join([p.name, *p.paths]) + "', " + ", ".join(str(p.level(i, j)) for i, j in pairs) + ")" for p in patterns)
    cols = ", ".join(["pattern", *[f"p{i + 1}" for i in range(n)], *[f"l{i + 1}{j + 1}" for i, j in pairs]])
    joins = " ".join(f"JOIN idx x{i} ON x{i}.path = p{i}" + ("" if i == 1 else " AND x1.entity = x%d.entity" % i) for i in range(1, n + 1))
    meets = " AND ".join(f"x{i + 1}.code[1:l{i + 1}{j + 1} + 1] = x{j + 1}.code[1:l{i + 1}{j + 1} + 1] AND x{i + 1}.code[1:l{i + 1}{j + 1} + 2] <> x{j + 1}.code[1:l{i + 1}{j + 1} + 2]" for i, j in pairs)
    out = [
        f"idx AS MATERIALIZED {pruned(tree, eps, upper)}",
        f"spec AS (SELECT * FROM (VALUES {rows}) v({cols}))",
        f"inst AS MATERIALIZED (SELECT pattern, " + ", ".join(f"x{i}.terms AS t{i}" for i in range(1, n + 1)) + f" FROM spec {joins} WHERE {meets} {only})",
    ]
    size = " * ".join(f"len(t{i})" for i in range(1, n + 1))
    out.append(f"tot AS (SELECT pattern, CAST({f'sum({size})' if occurrence else 'count(*)'} AS BIGINT) AS n_inst FROM inst GROUP BY pattern)")
    for k in range(1, n + 1):
        for s in combinations(range(1, n + 1), k):
            name, inner = "".join(map(str, s)), "inst"
            for i in s:
                inner = f"(SELECT *, unnest(t{i}) AS w{i} FROM {inner})"
            weight = " * ".join([f"len(t{i})" for i in range(1, n + 1) if i not in s]) if occurrence and k < n else "1"
            out.append(f"m{name} AS (SELECT pattern, {', '.join(f'w{i}' for i in s)}, CAST(sum({weight}) AS BIGINT) AS c_{name} FROM {inner} GROUP BY ALL)")
    full = "".join(map(str, range(1, n + 1)))
    tables = f"m{full} JOIN tot USING (pattern)" + "".join(f" JOIN m{''.join(map(str, s))} USING (pattern, {', '.join(f'w{i}' for i in s)})" for k in range(1, n) for s in combinations(range(1, n + 1), k))
    out.append(f"counts AS (SELECT * FROM {tables})")
    return ", ".join(out)


def scores(n: int) -> str:
    """CTE ``scored`` over ``counts``: h_i, h_joint, tpc, ratio."""
    every = [s for k in range(n + 1) for s in combinations(range(1, n + 1), k)]
    held = lambda s: "c_" + "".join(map(str, s)) if s else "n_inst"
    events = ["(" + " ".join(("+" if (len(s) - len(a)) % 2 == 0 else "-") + held(s) for s in every if set(a) <= set(s)) + ")" for a in every]
    single = ", ".join(f"log2(n_inst) - ({xl(f'c_{i}')} + {xl(f'(n_inst - c_{i})')}) / n_inst AS h_{i}" for i in range(1, n + 1))
    joint = f"log2(n_inst) - ({' + '.join(map(xl, events))}) / n_inst AS h_joint"
    total = " + ".join(f"h_{i}" for i in range(1, n + 1))
    return f"scored AS (SELECT *, CASE WHEN h_joint > 1e-12 THEN tpc / h_joint ELSE 0 END AS ratio FROM (SELECT *, CASE WHEN abs({total} - h_joint) < 1e-12 THEN 0 ELSE {total} - h_joint END AS tpc FROM (SELECT *, {single}, {joint} FROM counts)))"


def affinity(tree: str, patterns: list[Pattern], eps: float = 0.0, k: int | None = 50, occurrence: bool = False, select_by: str = "tpc", g: str = "square", where: str = "TRUE", only: str = "", upper: bool = True) -> str:
    """CTEs ending in ``aff``: pattern, size, score, k_used."""
    n = patterns[0].size
    cut = "" if k is None else f"QUALIFY row_number() OVER (PARTITION BY pattern ORDER BY round({select_by}, 9) DESC, {', '.join(f'w{i}' for i in range(1, n + 1))}) <= {k}"
    factor = n * n / (n - 1) ** 2 if g == "square" else 1.0
    return f"{subset_counts(tree, patterns, eps, occurrence, only, upper)}, {scores(n)}, aff AS (SELECT pattern, {n} AS size, {factor}::DOUBLE * avg(ratio) AS score, count(*) AS k_used FROM (SELECT * FROM scored WHERE {where} {cut}) GROUP BY pattern)"


def value_affinity(tree: str, patterns: list[Pattern]) -> str:
    rows = ", ".join(f"('{p.name}', '{p.paths[0]}', '{p.paths[1]}')" for p in patterns)
    h = lambda c: f"(SELECT pattern, log2(sum(c)) - sum({xl('c')}) / sum(c) AS h FROM (SELECT pattern, count(*) AS c FROM inst GROUP BY pattern, {c}) GROUP BY pattern)"
    return f"""WITH lv AS (SELECT entity, path, lower(value) AS v FROM {leaves_sql(tree)}), inst AS (SELECT pattern, a.v AS v1, b.v AS v2 FROM (VALUES {rows}) s(pattern, p1, p2) JOIN lv a ON a.path = p1 JOIN lv b ON b.path = p2 AND a.entity = b.entity)
SELECT pattern, 2 AS size, round(CASE WHEN j.h > 1e-12 THEN 4.0 * (x.h + y.h - j.h) / j.h ELSE 0 END, 6) AS score FROM {h('v1, v2')} j JOIN {h('v1')} x USING (pattern) JOIN {h('v2')} y USING (pattern)"""


def hits(tree: str, which: str = "", asked: str | None = None) -> str:
    """CTEs ``q`` and ``hits`` (query_id, pos, term, entity, code, dewey, path, tf, len) of the planted (or the given) queries."""
    return f"""q AS {asked or planted_sql(tree, which)}, tok AS (SELECT entity, dewey, CAST(string_split(dewey, ',') AS BIGINT[]) AS code, path, {words()} AS ws FROM {leaves_sql(tree)}),
hits AS MATERIALIZED (SELECT query_id, pos, term, meant, entity, code, dewey, path, len(list_filter(ws, lambda w: w = term)) AS tf, len(ws) AS len FROM tok JOIN q ON list_contains(ws, term))"""


def candidates(source: str = "hits", name: str = "cand") -> str:
    """CTE: query_id, entity, l (sorted distinct leaves), size, answer_key, lca_level; queries of two keywords."""
    leaf = "{'code': %s.code, 'path': %s.path}"
    a, b = leaf % ("a", "a"), leaf % ("b", "b")
    same = "list_sum(list_transform(range(1, least(len(l[1].code), len(l[2].code)) + 1), lambda k: CASE WHEN l[1].code[1:k] = l[2].code[1:k] THEN 1 ELSE 0 END)) - 1"
    return f"""{name} AS (SELECT *, len(l) AS size, array_to_string(list_transform(l, lambda x: array_to_string(x.code, ',')), '|') AS answer_key, CASE WHEN len(l) = 1 THEN len(l[1].code) - 1 ELSE {same} END AS lca_level
FROM (SELECT DISTINCT a.query_id, a.entity, list_sort(list_distinct([{a}, {b}])) AS l FROM {source} a JOIN {source} b ON a.query_id = b.query_id AND a.entity = b.entity AND a.pos = 0 AND b.pos = 1))"""


def ancestors() -> str:
    """CTEs ``masks`` and ``cover`` over ``hits``."""
    return """masks AS (SELECT query_id, node, bit_or(1 << pos) AS mask FROM (SELECT query_id, CAST(pos AS BIGINT) AS pos, unnest(list_transform(range(2, len(code) + 1), lambda k: code[1:k])) AS node FROM hits) GROUP BY ALL),
whole AS (SELECT query_id, bit_or(1 << CAST(pos AS BIGINT)) AS whole FROM q GROUP BY ALL), cover AS (SELECT query_id, node FROM masks JOIN whole USING (query_id) WHERE mask = whole)"""


def owned() -> str:
    """CTE ``owned``: each hit with its deepest covering ancestor-or-self."""
    return """owned AS (SELECT query_id, pos, code, arg_max(node, len(node)) AS low FROM (SELECT query_id, pos, code, unnest(list_transform(range(2, len(code) + 1), lambda k: code[1:k])) AS node FROM hits) JOIN cover USING (query_id, node) GROUP BY ALL)"""


def inverted(tree: str) -> str:
    return f"(SELECT term, entity, dewey, path, CAST(count(*) AS BIGINT) AS tf FROM (SELECT entity, dewey, path, unnest({words()}) AS term FROM {leaves_sql(tree)}) GROUP BY ALL)"


def value_entropy(tree: str) -> str:
    """pattern, score: entropy over the whole values of each path."""
    return f"(SELECT replace(path, '/', ' ') || repeat(' -1', len(string_split(path, '/')) - 1) AS pattern, log2(sum(c)) - sum({xl('c')}) / sum(c) AS score FROM (SELECT path, lower(value) AS v, count(*) AS c FROM {leaves_sql(tree)} GROUP BY ALL) GROUP BY path)"


def node_rank(tree: str, rounds: int) -> str:
    """CTEs ending in ``r{rounds}``: node, e.  One CTE a round."""
    out = [
        f"nd AS MATERIALIZED (SELECT DISTINCT code[1:k] AS node, code[1:k - 1] AS parent FROM (SELECT code, unnest(range(1, len(code) + 1)) AS k FROM (SELECT CAST(string_split(dewey, ',') AS BIGINT[]) AS code FROM {leaves_sql(tree)})))",
        "kid AS MATERIALIZED (SELECT parent, count(*) AS kids FROM nd GROUP BY parent)",
        "r0 AS MATERIALIZED (SELECT node, parent, 1.0::DOUBLE / (SELECT count(*) FROM nd) AS e FROM nd)",
    ]
    for k in range(rounds):
        out.append(f"r{k + 1} AS MATERIALIZED (SELECT x.node, x.parent, 0.15::DOUBLE / (SELECT count(*) FROM nd) + 0.425 * coalesce(u.e / kid.kids, 0) + 0.425 * coalesce(b.e, 0) AS e FROM r{k} x LEFT JOIN r{k} u ON u.node = x.parent LEFT JOIN kid ON kid.parent = x.parent LEFT JOIN (SELECT parent, sum(e) AS e FROM r{k} GROUP BY parent) b ON b.parent = x.node)")
    return ", ".join(out)


def type_counts() -> str:
    """CTEs over ``hits``: f (keyword counts by type), via, best (the inferred type)."""
    return """f AS MATERIALIZED (SELECT query_id, pos, type, count(DISTINCT node) AS f FROM (SELECT query_id, pos, unnest(list_transform(range(2, len(code) + 1), lambda k: code[1:k])) AS node, unnest(list_transform(range(2, len(code) + 1), lambda k: array_to_string(string_split(path, '/')[1:k], '/'))) AS type FROM hits) GROUP BY ALL),
via AS MATERIALIZED (SELECT query_id, type, ln(1 + sum(f)) AS via FROM f GROUP BY ALL),
p AS (SELECT query_id, type, ln(1 + product(f)) * pow(0.8, len(string_split(type, '/')) - 1) AS confidence FROM f JOIN (SELECT query_id, count(*) AS words FROM q GROUP BY query_id) USING (query_id) GROUP BY query_id, type, words HAVING count(*) = words),
best AS MATERIALIZED (SELECT query_id, type AS target, len(string_split(type, '/')) AS level, confidence FROM p QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY round(confidence, 9) DESC, type) = 1)"""


def type_scores(tree: str, deepest: int) -> str:
    """CTEs ending in ``typed``: query_id, node, score, mask.  One CTE a level of the tree, from its leaves upwards."""
    out = [
        f"nt AS (SELECT type, count(*) AS n_nodes FROM (SELECT DISTINCT code[1:k] AS node, array_to_string(string_split(path, '/')[1:k], '/') AS type FROM (SELECT code, path, unnest(range(1, len(code) + 1)) AS k FROM {index(tree)})) GROUP BY type)",
        "leafs AS MATERIALIZED (SELECT h.query_id, level, h.path AS type, h.code AS node, any_value(via) * sum(w) / sqrt(sum(w * w)) AS score, bit_or(1 << CAST(pos AS BIGINT)) AS mask FROM (SELECT hits.*, level, via, ln(1 + n_nodes / (1 + f)) * (1 + ln(tf)) AS w FROM hits JOIN best USING (query_id) JOIN f ON f.query_id = hits.query_id AND f.pos = hits.pos AND f.type = path JOIN via ON via.query_id = hits.query_id AND via.type = path JOIN nt ON nt.type = path WHERE path = target OR starts_with(path, target || '/')) h GROUP BY ALL)",
    ]
    last = "leafs"
    for depth in range(deepest, 2, -1):
        up = f"SELECT {last}.query_id, level, array_to_string(string_split({last}.type, '/')[1:{depth - 1}], '/') AS type, node[1:{depth - 1}] AS node, sum(score * via) / sqrt(count(*)) AS score, bit_or(mask) AS mask FROM {last} JOIN via ON via.query_id = {last}.query_id AND via.type = {last}.type WHERE len(node) = {depth} AND len(node) > level GROUP BY ALL"
        out.append(f"up{depth} AS MATERIALIZED (SELECT * FROM {last} WHERE len(node) < {depth} OR len(node) = level UNION ALL {up})")
        last = f"up{depth}"
    return ", ".join([*out, f"typed AS (SELECT * FROM {last})"])
