"""Registered experiments on several vector sets: recall and error against size.

Each query is beside its SQL twin; the twin draws the same families and follows the same
rules of size, rank and tie.  Sets come as `vecs`, so one text serves them all.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments as ex
from . import oracle as o
from .families import HalfspaceFamily, StripeFamily, XorThresholdFamily
from .operators import measures, projections
from .sources import features

SIZES = (8, 16, 24, 32, 48, 64)
TARGETS = (0.5, 0.7, 0.85, 0.9, 0.95)
#: Windows at twice the usual distance of the k-th neighbour on each set (sf0.1).
WINDOWS = {"emb64": 2.4, "doc128": 1.3, "tri128": 0.7, "conv192": 2.0}
PAIRS, NEAR_PAIRS, ERROR_BYTES, BIN = 100_000, 1_000, 32, 0.1

# -- SQL of the sets ---------------------------------------------------------------------


def _dense(counts: str) -> str:
    """CTE `vecs` from CTE `c` (vec_id, dim, c), normalised, 128 parts."""
    return f"""{counts}, z AS (SELECT vec_id, dim, c / sqrt(sum(c * c) OVER (PARTITION BY vec_id)) AS x FROM c),
  vecs AS (SELECT g.vec_id, list(COALESCE(x, 0.0)::DOUBLE ORDER BY j) AS v FROM (SELECT DISTINCT vec_id FROM c) g CROSS JOIN range(128) r(j) LEFT JOIN z ON z.vec_id = g.vec_id AND z.dim = j GROUP BY g.vec_id)"""


SETS = {
    "emb64": (64, o.VECS),
    "doc128": (128, _dense(f"""w AS (SELECT doc_id AS vec_id, unnest(string_split(lower(text), ' ')) AS w FROM documents),
  c AS (SELECT vec_id, {o.bucket('w')} AS dim, count(*) AS c FROM w WHERE w <> '' GROUP BY 1, 2)""")),
    "tri128": (128, _dense(f"""l AS (SELECT doc_id AS vec_id, string_split(lower(text), '') AS c FROM documents), w AS (SELECT vec_id, unnest(list_transform(range(1, len(c) - 1), lambda i: c[i] || c[i + 1] || c[i + 2])) AS w FROM l WHERE len(c) >= 3),
  m AS (SELECT vec_id, w, count(*) AS k FROM w GROUP BY 1, 2), c AS (SELECT vec_id, {o.bucket('w')} AS dim, sum(k)::BIGINT AS c FROM m GROUP BY 1, 2)""")),
}
#: The settings by the number of rows, as experiments.scale_rule says.
RULE = "cfg AS (SELECT CASE WHEN count(*) <= 2000 THEN 10 WHEN count(*) < 1000000 THEN 20 ELSE 100 END AS k, CASE WHEN count(*) <= 2000 THEN 5 WHEN count(*) < 1000000 THEN 10 ELSE 20 END AS t, CASE WHEN count(*) <= 2000 THEN 4 WHEN count(*) < 1000000 THEN 5 ELSE 10 END AS t2 FROM vecs)"
K, SHORT, FIRST = "(SELECT k FROM cfg)", "(SELECT t * k FROM cfg)", "(SELECT t2 * t * k FROM cfg)"
QV = "FROM {b} q JOIN {b} d ON q.i = d.i AND q.vec_id % 100 = 0 AND q.vec_id <> d.vec_id"


def _exact(metric: str) -> str:
    return f"e AS (SELECT q.vec_id AS query_id, d.vec_id AS vec_id, round({o.DISTANCE[metric]}, 9) AS d FROM vecs q JOIN vecs d ON q.vec_id % 100 = 0 AND q.vec_id <> d.vec_id), truth AS (SELECT * FROM e QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY d, vec_id) <= {K})"


def _estimates(b: str, norm: bool, n: int, sizes: tuple[int, ...]) -> str:
    """CTE z_b (query_id, vec_id, bytes, sym, asym) of the prefixes of bits `b`."""
    left = 4 * norm
    grid = f"(SELECT unnest({[s for s in sizes]}) AS bytes)"
    sums = f"""SELECT q.vec_id AS query_id, d.vec_id AS vec_id, bytes, sum((q.bt <> d.bt)::INT) / (8.0 * (bytes - {left})) AS sym, sum(CASE WHEN q.bt <> d.bt THEN q.w ELSE 0 END) / (8.0 * (bytes - {left})) AS asym,
    sum(q.w) / (8.0 * (bytes - {left})) AS total {QV.format(b=b)} JOIN {grid} ON q.i < 8 * (bytes - {left}) GROUP BY 1, 2, 3"""
    if not norm:
        return f"z_{b} AS (SELECT query_id, vec_id, bytes, round(sym, 9) AS sym, round(asym, 9) AS asym FROM ({sums}))"
    from .functions import theory

    c = theory.cos_scale(n)
    flip = f"CASE WHEN ((1 - {c!r} * asym) + ({c!r} * (total - asym) - 1)) / 2 >= 0 THEN 1 - {c!r} * asym ELSE {c!r} * (total - asym) - 1 END"
    far = "round(sqrt(greatest(x.nv * x.nv + y.nv * y.nv - 2 * ({c}) * x.nv * y.nv, 0)), 9)"
    return f"""nr AS (SELECT vec_id, sqrt(list_dot_product(v, v)) AS nv FROM vecs), z_{b} AS (SELECT query_id, s.vec_id, bytes, {far.format(c='cos(pi() * sym)')} AS sym, {far.format(c=flip)} AS asym
    FROM ({sums}) s JOIN nr x ON x.vec_id = s.vec_id JOIN nr y ON y.vec_id = query_id)"""


def _projected(n: int) -> str:
    """CTE z_rp (query_id, vec_id, bytes, proj): Gaussian projection in bytes / 4 dimensions."""
    d = SIZES[-1] // 4
    return f"""rp AS (SELECT i, list(g ORDER BY j) AS a FROM (SELECT i, j, {o.gauss('rp')} AS g FROM range({d}) r(i), range({n}) s(j)) GROUP BY i),
  pj AS (SELECT vec_id, i, list_dot_product(a, v) / sqrt({d}) AS x FROM vecs, rp),
  z_rp AS (SELECT q.vec_id AS query_id, d.vec_id AS vec_id, bytes, round(sqrt(sum((q.x - d.x) * (q.x - d.x)) * any_value({d} / (bytes // 4))), 9) AS proj FROM pj q JOIN pj d ON q.i = d.i AND q.vec_id % 100 = 0 AND q.vec_id <> d.vec_id
    JOIN (SELECT unnest({list(SIZES)}) AS bytes) ON q.i < bytes // 4 GROUP BY 1, 2, 3)"""


def _curve_sql(vecs: str, ctes: list[str], arms: list[tuple[str, str]], metric: str, three: bool) -> str:
    """WITH ... down to `curve` (method, mode, bytes, recall).  arms: (method, CTE)."""
    parts = []
    for method, z in arms:
        if method == "rp":
            parts.append(f"SELECT 'rp' AS method, 'proj' AS mode, bytes, query_id, vec_id FROM {z} QUALIFY row_number() OVER (PARTITION BY query_id, bytes ORDER BY proj, vec_id) <= {SHORT}")
            continue
        for mode in ("sym", "asym"):
            parts.append(f"SELECT '{method}' AS method, '{mode}' AS mode, bytes, query_id, vec_id FROM {z} QUALIFY row_number() OVER (PARTITION BY query_id, bytes ORDER BY {mode}, vec_id) <= {SHORT}")
        if three:
            first = f"(SELECT * FROM {z} QUALIFY row_number() OVER (PARTITION BY query_id, bytes ORDER BY sym, vec_id) <= {FIRST})"
            parts.append(f"SELECT '{method}' AS method, 'three_step' AS mode, bytes, query_id, vec_id FROM {first} QUALIFY row_number() OVER (PARTITION BY query_id, bytes ORDER BY asym, vec_id) <= {SHORT}")
    tail = [
        f"sh AS ({' UNION ALL '.join(f'({p})' for p in parts)})",
        f"best AS (SELECT method, mode, bytes, query_id, vec_id FROM sh JOIN e USING (query_id, vec_id) QUALIFY row_number() OVER (PARTITION BY method, mode, bytes, query_id ORDER BY d, vec_id) <= {K})",
        "curve AS (SELECT method, mode, bytes::INT AS bytes, round(count(truth.d) / (SELECT count(*) FROM truth), 6) AS recall FROM best LEFT JOIN truth USING (query_id, vec_id) GROUP BY 1, 2, 3)",
    ]
    return "WITH " + ", ".join([vecs, RULE, _exact(metric), *ctes, *tail])


def curve_l2_sql(name: str) -> str:
    n, vecs = SETS[name]
    m = 8 * SIZES[-1]
    ctes = [o.stripe(m, WINDOWS[name], name="sb", n=n), _estimates("sb", False, n, SIZES), o.half(m, name="hb", n=n), _estimates("hb", True, n, SIZES), _projected(n)]
    return _curve_sql(vecs, ctes, [("stripe", "z_sb"), ("halfspace", "z_hb"), ("rp", "z_rp")], "l2", True)


def curve_l1_sql(name: str) -> str:
    n, vecs = SETS[name]
    m, ctes = 8 * SIZES[-1], []
    for b in (1, 2, 4):
        own = o.xor(b, m, name=f"x{b}")
        # the box and its reach are the same for each b
        ctes += [own if b == 1 else own[own.index(f"f_x{b} AS") :], _estimates(f"x{b}", False, n, SIZES)]
    return _curve_sql(vecs, ctes, [(f"xor_b{b}", f"z_x{b}") for b in (1, 2, 4)], "l1", False)


def error_sql(name: str, sizes: tuple[int, ...], near: bool) -> str:
    """WITH ... down to `es` (method, bytes, d_true, d_est)."""
    from .functions import theory

    n, vecs = SETS[name]
    m, d = 8 * max(sizes), o.DISTANCE["l2"].replace("d.v", "a.v").replace("q.v", "b.v")
    held = f"held AS (SELECT * FROM vecs WHERE {o.u1('pairs-node', 'vec_id')} < {measures.NODES}.0 / (SELECT count(*) FROM vecs))"
    all_pairs = f"(SELECT a.vec_id AS id_a, b.vec_id AS id_b, {d} AS d_true FROM held a JOIN held b ON a.vec_id < b.vec_id)"
    if near:
        kth = f"kth AS (SELECT d FROM (SELECT q.vec_id AS query_id, d.vec_id AS vec_id, {o.DISTANCE['l2']} AS d FROM vecs q JOIN vecs d ON q.vec_id % 100 = 0 AND q.vec_id <> d.vec_id) QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY d, vec_id) = {K})"
        drawn = f"{RULE}, {kth}, pr AS (SELECT * FROM {all_pairs} WHERE d_true <= (SELECT avg(d) + stddev_pop(d) FROM kth) ORDER BY md5('pairs|' || id_a || '|' || id_b), id_a, id_b LIMIT {NEAR_PAIRS})"
    else:
        drawn = f"pr AS (SELECT * FROM {all_pairs} WHERE {o.u('pairs', 'id_a', 'id_b')} < (SELECT {PAIRS}.0 / greatest(1.0, count(*) * (count(*) - 1) / 2) FROM held))"
    grid = f"(SELECT unnest({list(sizes)}) AS bytes)"

    def met(b: str, left: int) -> str:
        per = f"(8.0 * (bytes - {left}))"
        return f"""m_{b} AS (SELECT id_a, id_b, bytes, any_value(d_true) AS d_true, round(sum((x.bt <> y.bt)::INT) / {per}, 15) AS sym, sum(CASE WHEN x.bt <> y.bt THEN x.w ELSE 0 END) / {per} AS asym, sum(x.w) / {per} AS total
    FROM pr JOIN {b} x ON x.vec_id = id_a JOIN {b} y ON y.vec_id = id_b AND x.i = y.i JOIN {grid} ON x.i < 8 * (bytes - {left}) GROUP BY id_a, id_b, bytes)"""

    c = theory.cos_scale(n)
    flip = f"CASE WHEN ((1 - {c!r} * asym) + ({c!r} * (total - asym) - 1)) / 2 >= 0 THEN 1 - {c!r} * asym ELSE {c!r} * (total - asym) - 1 END"
    far = "SELECT 'halfspace_{k}' AS method, bytes, d_true, sqrt(greatest(x.nv * x.nv + y.nv * y.nv - 2 * ({c}) * x.nv * y.nv, 0)) AS d_est FROM m_hb JOIN nr x ON x.vec_id = id_a JOIN nr y ON y.vec_id = id_b"
    window = f"{WINDOWS[name]} / {o.WINDOW}"
    arms = [f"SELECT 'stripe_{k}' AS method, bytes, d_true, l2 * {window} AS d_est FROM ({o.interpolated(k, 'm_sb', k, 'bytes, d_true')})" for k in ("sym", "asym")]
    arms += [far.format(k="sym", c="cos(pi() * sym)"), far.format(k="asym", c=flip)]
    axes = max(sizes) // 4
    rp = f"""rp AS (SELECT i, list(g ORDER BY j) AS a FROM (SELECT i, j, {o.gauss('rp')} AS g FROM range({axes}) r(i), range({n}) s(j)) GROUP BY i), pj AS (SELECT vec_id, i, list_dot_product(a, v) AS x FROM vecs, rp)"""
    arms.append(f"SELECT 'rp' AS method, bytes, any_value(d_true) AS d_true, sqrt(sum((x.x - y.x) * (x.x - y.x)) / any_value(bytes // 4)) AS d_est FROM pr JOIN pj x ON x.vec_id = id_a JOIN pj y ON y.vec_id = id_b AND x.i = y.i JOIN {grid} ON x.i < bytes // 4 GROUP BY id_a, id_b, bytes")
    ctes = [vecs, held, drawn, o.stripe(m, WINDOWS[name], name="sb", n=n), o.half(m, name="hb", n=n), met("sb", 0), met("hb", 4), "nr AS (SELECT vec_id, sqrt(list_dot_product(v, v)) AS nv FROM vecs)", rp, o.knots("sym"), o.knots("asym")]
    return "WITH " + ", ".join([*ctes, f"es AS ({' UNION ALL '.join(f'({x})' for x in arms)})"])


# -- the same in Spark -------------------------------------------------------------------


def _loaded(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame, int, tuple[int, int, int]]:
    v = features.SETS[name][0](spark, sf_dir).persist()
    return v, features.held_queries(v), features.SETS[name][1], ex.scale_rule(v.count())


def curve_l2(spark: SparkSession, sf_dir: str, name: str, pca: bool = False, loaded: tuple | None = None) -> DataFrame:
    v, q, n, (k, t, t2) = loaded or _loaded(spark, sf_dir, name)
    m = 8 * SIZES[-1]
    families = {} if pca else {"stripe": StripeFamily(n, m, "stripe", window=WINDOWS[name]), "halfspace": HalfspaceFamily(n, m, "half")}
    rp = projections.gaussian_projection(n, SIZES[-1] // 4)
    return ex.recall_curve(v, q, families, SIZES, k, t, t2, "l2", (rp, projections.fit_pca(v, n, SIZES[-1] // 4)) if pca else (rp,))


def curve_l1(spark: SparkSession, sf_dir: str, name: str, loaded: tuple | None = None) -> DataFrame:
    v, q, _, (k, t, _) = loaded or _loaded(spark, sf_dir, name)
    lo, hi = features.box(v)
    families = {f"xor_b{b}": XorThresholdFamily(lo, hi, 8 * SIZES[-1], b, "xor") for b in (1, 2, 4)}
    return ex.recall_curve(v, q, families, SIZES, k, t, 0, "l1")


def _rounded(curve: DataFrame) -> DataFrame:
    return curve.select("method", "mode", "bytes", F.round("recall", 6).alias("recall"))


def _size_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Least sizes for target recalls, L2 and L1 methods, over vectors made once."""
    loaded = _loaded(spark, sf_dir, name)
    both = curve_l2(spark, sf_dir, name, loaded=loaded).where("mode <> 'three_step' AND method <> 'rp'").unionByName(curve_l1(spark, sf_dir, name, loaded))
    wide = measures.reduction(measures.min_size(_rounded(both), TARGETS))
    kept = [F.col(c).cast("double").alias(c) for c in ("sym_bytes", "asym_bytes")]
    return wide.select("method", "target", *kept, (F.round("reduction", 6) + 0.0).alias("reduction"))


def _size_sql(name: str) -> str:
    part = lambda sql: f"SELECT * FROM ({sql} SELECT * FROM curve)"
    return (
        f"WITH curve AS ({part(curve_l2_sql(name))} WHERE mode <> 'three_step' AND method <> 'rp' UNION ALL {part(curve_l1_sql(name))}), g AS (SELECT unnest({list(TARGETS)}) AS target), "
        "z AS (SELECT method, mode, target, min(bytes) FILTER (recall >= target) AS bytes FROM curve, g GROUP BY 1, 2, 3), "
        "w AS (SELECT method, target, max(bytes) FILTER (mode = 'sym') AS sym_bytes, max(bytes) FILTER (mode = 'asym') AS asym_bytes FROM z GROUP BY 1, 2) "
        "SELECT method, target::DOUBLE AS target, sym_bytes::DOUBLE AS sym_bytes, asym_bytes::DOUBLE AS asym_bytes, round(1 - asym_bytes / sym_bytes, 6) + 0.0 AS reduction FROM w"
    )


def errors(spark: SparkSession, sf_dir: str, name: str, sizes: tuple[int, ...], near: bool, pca: bool = False) -> DataFrame:
    v, q, n, (k, _, _) = _loaded(spark, sf_dir, name)
    m = 8 * max(sizes)
    pairs = measures.sample_pairs(v, NEAR_PAIRS, max_distance=ex.near_range(v, q, k)) if near else measures.sample_pairs(v, PAIRS)
    if pca:
        return ex.pair_errors(pairs, {}, sizes, n, (projections.fit_pca(v, n, max(sizes) // 4),))
    families = {"stripe": StripeFamily(n, m, "stripe", window=WINDOWS[name]), "halfspace": HalfspaceFamily(n, m, "half")}
    return ex.pair_errors(pairs, families, sizes, n, (projections.gaussian_projection(n, max(sizes) // 4),))


def _by_size(rows: DataFrame) -> DataFrame:
    got = measures.mse_by_size(rows, float("inf"))
    return got.select("method", "bytes", "n", (F.round("mse", 6) + 0.0).alias("mse"))


def _by_bin(rows: DataFrame) -> DataFrame:
    got = measures.mse_by_bin(rows, BIN)
    return got.select("method", "bin", "n", (F.round("mse", 6) + 0.0).alias("mse"), (F.round("bias", 6) + 0.0).alias("bias"))


def register_all(register: Callable) -> None:
    error = "avg((d_est - d_true) * (d_est - d_true))"
    for name in ("emb64", "doc128"):
        register(f"mse_by_size_{name}", error_sql(name, SIZES, True) + f" SELECT method, bytes::INT AS bytes, count(*)::BIGINT AS n, round({error}, 6) + 0.0 AS mse FROM es GROUP BY 1, 2")(
            lambda spark, sf_dir, name=name: _by_size(errors(spark, sf_dir, name, SIZES, True))
        )
        register(f"mse_by_bin_{name}", error_sql(name, (ERROR_BYTES,), False) + f" SELECT method, floor(d_true / {BIN})::INT AS bin, count(*)::BIGINT AS n, round({error}, 6) + 0.0 AS mse, round(avg(d_est - d_true), 6) + 0.0 AS bias FROM es GROUP BY 1, 2")(
            lambda spark, sf_dir, name=name: _by_bin(errors(spark, sf_dir, name, (ERROR_BYTES,), False))
        )
        register(f"mse_by_size_pca_{name}")(lambda spark, sf_dir, name=name: _by_size(errors(spark, sf_dir, name, SIZES, True, pca=True)))
        register(f"mse_by_bin_pca_{name}")(lambda spark, sf_dir, name=name: _by_bin(errors(spark, sf_dir, name, (ERROR_BYTES,), False, pca=True)))
    for name in SETS:
        register(f"recall_curve_l2_{name}", curve_l2_sql(name) + " SELECT method, mode, bytes, recall FROM curve")(lambda spark, sf_dir, name=name: _rounded(curve_l2(spark, sf_dir, name)))
        register(f"min_size_table_{name}", _size_sql(name))(lambda spark, sf_dir, name=name: _size_table(spark, sf_dir, name))
    for name in ("emb64", "tri128"):
        register(f"recall_curve_l1_{name}", curve_l1_sql(name) + " SELECT method, mode, bytes, recall FROM curve")(lambda spark, sf_dir, name=name: _rounded(curve_l1(spark, sf_dir, name)))
    for name in (*SETS, "conv192"):
        register(f"recall_projections_{name}")(lambda spark, sf_dir, name=name: _rounded(curve_l2(spark, sf_dir, name, pca=True)))
    register("recall_curve_l2_conv192")(lambda spark, sf_dir: _rounded(curve_l2(spark, sf_dir, "conv192")))
