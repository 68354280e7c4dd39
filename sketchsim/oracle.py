"""SQL pieces from which the twins of the queries are put together."""

from __future__ import annotations

from .functions import theory

M, N, WINDOW = 64, 64, 2.4
K, T, T2 = 10, 5, 4


def u(key: str, i: str, j: str) -> str:
    return f"((('0x' || substr(md5('{key}|' || {i} || '|' || {j}), 1, 13))::BIGINT + 0.5) / 4503599627370496.0)"


def u1(key: str, i: str) -> str:
    return f"((('0x' || substr(md5('{key}|' || {i}), 1, 13))::BIGINT + 0.5) / 4503599627370496.0)"


def gauss(key: str, i: str = "i", j: str = "j") -> str:
    return f"round(sqrt(-2 * ln({u(key + 'a', i, j)})) * cos(2 * pi() * {u(key + 'b', i, j)}), 9)"


VECS = "vecs AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings)"


def stripe(m: int = M, window: float | str = WINDOW, key: str = "stripe", name: str = "b", n: int = N) -> str:
    return f"""
  f_{name} AS (SELECT i, list(g ORDER BY j) AS a, any_value(ph) AS ph FROM (
    SELECT i, j, {gauss(key)} AS g, round({window} * {u(key + '-phase', 'i', '0')}, 9) AS ph FROM range({m}) r(i), range({n}) s(j)) GROUP BY i),
  g_{name} AS (SELECT vec_id, i, (list_dot_product(a, v) + ph) / {window} AS g FROM vecs, f_{name}),
  {name} AS (SELECT vec_id, i, ((floor(g)::BIGINT % 2) + 2) % 2 AS bt, least(ceil(g) - g, g - floor(g)) AS w FROM g_{name})"""


def half(m: int = M, key: str = "half", name: str = "b", n: int = N) -> str:
    return f"""
  r_{name} AS (SELECT i, j, {gauss(key)} AS g FROM range({m}) r(i), range({n}) s(j)),
  f_{name} AS (SELECT i, list(g ORDER BY j) AS a, sqrt(sum(g * g)) AS size FROM r_{name} GROUP BY i),
  {name} AS (SELECT vec_id, i, (list_dot_product(a, v) >= 0)::INT AS bt,
    abs(list_dot_product(a, v)) / size / sqrt(list_dot_product(v, v)) AS w FROM vecs, f_{name})"""


BOX = "box AS (SELECT dim, min(x) AS lo, max(x) AS hi FROM (SELECT unnest(v) AS x, unnest(range(len(v))) AS dim FROM vecs) GROUP BY dim)"


def xor(b: int, m: int = M, key: str = "xor", weighted: bool = False, name: str = "b") -> str:
    k = "(1 + dim % 3)" if weighted else "1"
    return f"""
  {BOX},
  reach AS (SELECT dim, lo, hi, {k} AS k, sum({k} * (hi - lo)) OVER (ORDER BY dim) AS upto, sum({k} * (hi - lo)) OVER () AS total FROM box),
  f_{name} AS (SELECT i, j, min(dim) AS s FROM range({m}) r(i), range({b}) t(j), reach WHERE upto > {u(key + '-dim', 'i', 'j')} * total GROUP BY i, j),
  c_{name} AS (SELECT i, j, s, reach.k AS k, round(lo + (hi - lo) * {u(key + '-cut', 'i', 'j')}, 9) AS cut FROM f_{name} JOIN reach ON s = dim),
  {name} AS (SELECT vec_id, i, sum((v[s + 1] >= cut)::INT) % 2 AS bt, min(k * abs(v[s + 1] - cut)) AS w FROM vecs, c_{name} GROUP BY vec_id, i)"""


def pairs(name: str = "b", m: int = M) -> str:
    """Estimates of every query against every other row."""
    return f"""
  p_{name} AS (SELECT q.vec_id AS query_id, d.vec_id AS vec_id, sum((q.bt <> d.bt)::INT) / {float(m)} AS sym,
    sum(CASE WHEN q.bt <> d.bt THEN q.w ELSE 0 END) / {float(m)} AS asym, sum(q.w) / {float(m)} AS total
    FROM {name} q JOIN {name} d ON q.i = d.i AND q.vec_id % 100 = 0 AND q.vec_id <> d.vec_id GROUP BY 1, 2)"""


DISTANCE = {
    "l2": "sqrt(list_sum(list_transform(list_zip(d.v, q.v), lambda x: (x[1] - x[2]) * (x[1] - x[2]))))",
    "l1": "list_sum(list_transform(list_zip(d.v, q.v), lambda x: abs(x[1] - x[2])))",
    "cos": "1 - list_dot_product(d.v, q.v) / (sqrt(list_dot_product(d.v, d.v)) * sqrt(list_dot_product(q.v, q.v)))",
}
EXACT = "SELECT q.vec_id AS query_id, d.vec_id AS vec_id, {d} AS d FROM vecs q JOIN vecs d ON q.vec_id % 100 = 0 AND q.vec_id <> d.vec_id"


def exact(metric: str, name: str = "e") -> str:
    return f"{name} AS ({EXACT.format(d=DISTANCE[metric])})"


def ranked(source: str, value: str, keep: int) -> str:
    return f"SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY {value}, vec_id) AS rk FROM {source} QUALIFY rk <= {keep}"


def shortlist(mode: str, name: str = "b") -> str:
    """CTE `short`: the candidates of a mode."""
    if mode == "sym":
        return f"short AS ({ranked('p_' + name, 'sym', T * K)})"
    if mode == "asym_full":
        return f"short AS ({ranked('p_' + name, 'asym', T * K)})"
    return f"first AS (SELECT query_id, vec_id, sym, asym FROM ({ranked('p_' + name, 'sym', T2 * T * K)})), short AS ({ranked('first', 'asym', T * K)})"


def found(metric: str = "l2") -> str:
    """CTEs `e` and `res`: exact distances of the shortlist and its k best."""
    return f"{exact(metric)}, res AS ({ranked('(SELECT e.* FROM e JOIN short USING (query_id, vec_id))', 'd', K)})"


def knots(kind: str) -> str:
    return f"kn_{kind} AS (SELECT [{', '.join(map(repr, theory.lookup_table(kind)[1]))}]::DOUBLE[] AS l)"


def interpolated(kind: str, source: str, value: str, extra: str) -> str:
    """Rows of `source` with column l2 from the inverse table."""
    step, table = theory.lookup_table(kind)
    x = f"least({value} / {step!r}, {float(len(table) - 1)})"
    at = f"least(floor({x})::INT, {len(table) - 2})"
    return f"SELECT {extra}, {WINDOW} * (l[{at} + 1] + (l[{at} + 2] - l[{at} + 1]) * ({x} - {at})) AS l2 FROM {source}, kn_{kind}"


WORDS = "SELECT vec_id, i // 32 AS word, sum(bt::BIGINT << (i % 32))::BIGINT AS value FROM b GROUP BY 1, 2"


def bucket(word: str, n: int = 128) -> str:
    return f"('0x' || substr(md5({word}), 1, 13))::BIGINT % {n}"
