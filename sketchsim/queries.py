"""Registered queries of the search engine, each beside its SQL twin where SQL can say it.

Results are rounded to six places and every column is named, so both sides compare.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import curves
from . import experiments as ex
from . import oracle as o
from .families import HalfspaceFamily, StripeFamily, XorThresholdFamily
from .functions import expr, theory
from .operators import estimators as est
from .operators import measures, projections
from .plans.search import _meet, exact_knn, filter_native, filter_search, projection_search
from .sketching import sketch
from .sources import features, store
from .streaming import session_vectors, windowed_vectors

M, N, WINDOW = o.M, o.N, o.WINDOW
K, T, T2 = o.K, o.T, o.T2
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def r6(c: Column | str, name: str) -> Column:
    # adding zero turns a rounded -0.0 into 0.0
    return (F.round(F.col(c) if isinstance(c, str) else c, 6) + 0.0).alias(name)


def stripe_family(m: int = M) -> StripeFamily:
    return StripeFamily(N, m, "stripe", window=WINDOW)


def half_family(m: int = M) -> HalfspaceFamily:
    return HalfspaceFamily(N, m, "half")


def xor_family(vectors: DataFrame, b: int = 1, m: int = M, weighted: bool = False) -> XorThresholdFamily:
    lo, hi = features.box(vectors)
    w = tuple(1.0 + i % 3 for i in range(N)) if weighted else None
    return XorThresholdFamily(lo, hi, m, b, "xor", w)


FAMILIES: dict[str, Callable[[DataFrame], object]] = {
    "stripe": lambda v: stripe_family(), "halfspace": lambda v: half_family(), "xor": lambda v: xor_family(v, 2),
}
METRIC = {"stripe": "l2", "halfspace": "cos", "xor": "l1"}
FAMILY_SQL = {"stripe": o.stripe(), "halfspace": o.half(), "xor": o.xor(2)}


def _emb(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    v = features.emb64(spark, sf_dir)
    return v, features.held_queries(v)


# -- data ------------------------------------------------------------------------


@register("dataset_summary", "SELECT 'emb64' AS dataset, count(*)::BIGINT AS points, 64::BIGINT AS dims, (count(*) * 256)::BIGINT AS bytes FROM embeddings")
def dataset_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ex.dataset_summary(spark, sf_dir)


@register("dataset_summary_all")
def dataset_summary_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ex.dataset_summary(spark, sf_dir, tuple(features.SETS))


@register("vector_norms", f"WITH {o.VECS} SELECT vec_id, round(sqrt(list_dot_product(v, v)), 6) AS norm FROM vecs")
def vector_norms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return features.emb64(spark, sf_dir).select("vec_id", r6(expr.norm("vec"), "norm"))


@register("vector_box", f"WITH {o.VECS}, {o.BOX} SELECT dim::INT AS dim, round(lo, 6) AS lo, round(hi, 6) AS hi FROM box")
def vector_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    return features.box_rows(features.emb64(spark, sf_dir)).select("dim", r6("lo", "lo"), r6("hi", "hi"))


@register(
    "vector_mean",
    f"WITH {o.VECS} SELECT dim::INT AS dim, round(avg(x), 6) AS mean FROM (SELECT unnest(v) AS x, unnest(range(len(v))) AS dim FROM vecs) GROUP BY dim",
)
def vector_mean(spark: SparkSession, sf_dir: str) -> DataFrame:
    return features.emb64(spark, sf_dir).select(F.posexplode("vec").alias("dim", "x")).groupBy("dim").agg(r6(F.avg("x"), "mean"))


#: The dimensions that the vectors of the table have.
DIMS_SQL = "(SELECT DISTINCT unnest(range(len(v))) AS j FROM vecs) s(j)"


@register("family_gaussian_rows", f'WITH {o.VECS} SELECT i AS bit, j AS dim, {o.gauss("stripe")} AS "value", round({WINDOW} * {o.u("stripe-phase", "i", "0")}, 9) AS "offset" FROM range({M}) r(i), {DIMS_SQL}')
def family_gaussian_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The family's rows for each dimension of the table's vectors."""
    return stripe_family().rows(spark, features.dimensions(features.emb64(spark, sf_dir)))


@register(
    "family_sphere_rows",
    f'WITH {o.VECS}, r AS (SELECT i, j, {o.gauss("half")} AS g FROM range({M}) r(i), {DIMS_SQL}), z AS (SELECT i, sqrt(sum(g * g)) AS size FROM r GROUP BY i) SELECT i AS bit, j AS dim, round(g / size, 6) AS "value" FROM r JOIN z USING (i)',
)
def family_sphere_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The family's rows for each dimension of the table's vectors."""
    return half_family().rows(spark, features.dimensions(features.emb64(spark, sf_dir))).select("bit", "dim", r6("value", "value"))


@register("family_threshold_rows", f"WITH {o.VECS}, {o.xor(2)} SELECT i AS bit, j, s::BIGINT AS dim, round(cut, 6) AS threshold FROM c_b")
def family_threshold_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return xor_family(features.emb64(spark, sf_dir), 2).rows(spark).select("bit", "j", "dim", r6("threshold", "threshold"))


# -- sketches and weights ----------------------------------------------------------


def _bits(family) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = features.emb64(spark, sf_dir)
        out = sketch(v, family(v), encoding="bits")
        return out.select("vec_id", F.posexplode("bits").alias("bit", "bt"))

    return run


def _words(family) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = features.emb64(spark, sf_dir)
        return sketch(v, family(v), encoding="words").select("vec_id", F.posexplode("words").alias("word", "value"))

    return run


def _weights(family) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v, q = _emb(spark, sf_dir)
        return q.select("query_id", F.posexplode(family(v).weights(F.col("vec"))).alias("bit", "w")).select("query_id", "bit", r6("w", "weight"))

    return run


BITS_SQL = "WITH {v}, {f} SELECT vec_id, i::INT AS bit, bt::INT AS bt FROM b"
WORDS_SQL = "WITH {v}, {f} SELECT vec_id, word::INT AS word, value AS \"value\" FROM (" + o.WORDS + ")"
WEIGHTS_SQL = "WITH {v}, {f} SELECT vec_id AS query_id, i::INT AS bit, round(w, 6) AS weight FROM b WHERE vec_id % 100 = 0"
for _name, _family, _sql in (
    ("stripe", FAMILIES["stripe"], o.stripe()),
    ("halfspace", FAMILIES["halfspace"], o.half()),
    ("xor", FAMILIES["xor"], o.xor(2)),
):
    register(f"{_name}_bits" if _name != "xor" else "xor_bits_b2", BITS_SQL.format(v=o.VECS, f=_sql))(_bits(_family))
    register(f"{_name}_words", WORDS_SQL.format(v=o.VECS, f=_sql))(_words(_family))
    register(f"{_name}_weights", WEIGHTS_SQL.format(v=o.VECS, f=_sql))(_weights(_family))
for _b in (1, 4):
    register(f"xor_bits_b{_b}", BITS_SQL.format(v=o.VECS, f=o.xor(_b)))(_bits(lambda v, b=_b: xor_family(v, b)))
register("xor_bits_weighted", BITS_SQL.format(v=o.VECS, f=o.xor(2, weighted=True)))(_bits(lambda v: xor_family(v, 2, weighted=True)))


@register("stripe_coords", f"WITH {o.VECS}, {o.stripe()} SELECT vec_id, i::INT AS bit, round(g, 6) AS coord FROM g_b")
def stripe_coords(spark: SparkSession, sf_dir: str) -> DataFrame:
    coords = stripe_family().coords(F.col("vec"))
    return features.emb64(spark, sf_dir).select("vec_id", F.posexplode(coords).alias("bit", "c")).select("vec_id", "bit", r6("c", "coord"))


@register("stripe_packed", f"WITH {o.VECS}, {o.stripe()} SELECT vec_id, upper(string_agg(printf('%02x', x), '' ORDER BY byte)) AS sketch FROM (SELECT vec_id, i // 8 AS byte, sum(bt::INT << (i % 8)::INT)::INT AS x FROM b GROUP BY 1, 2) GROUP BY vec_id")
def stripe_packed(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = features.emb64(spark, sf_dir)
    return sketch(v, stripe_family(), encoding="packed", engine="arrow").select("vec_id", F.hex("sketch").alias("sketch"))


@register("halfspace_complement", f"WITH {o.VECS}, {o.half()} SELECT vec_id, word::INT AS word, (4294967295 - value)::BIGINT AS \"value\" FROM ({o.WORDS})")
def halfspace_complement(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = sketch(features.emb64(spark, sf_dir), half_family())
    return v.select("vec_id", F.posexplode(expr.complement("words", M)).alias("word", "value"))


@register("sketch_collisions", f"WITH {o.VECS}, {o.stripe(8)}, w AS (SELECT vec_id, sum(bt << i) AS x FROM b GROUP BY 1) SELECT count(*)::BIGINT AS n_rows, count(DISTINCT x)::BIGINT AS n_distinct FROM w")
def sketch_collisions(spark: SparkSession, sf_dir: str) -> DataFrame:
    sk = sketch(features.emb64(spark, sf_dir), stripe_family(8))
    return store.distinct_sketches(sk).select("n_rows", "n_distinct")


# -- estimates ------------------------------------------------------------------------


def scored(spark: SparkSession, sf_dir: str, family: Callable) -> DataFrame:
    """(query_id, vec_id, sym, asym, total, norms) of every query against every other row."""
    v, q = _emb(spark, sf_dir)
    fam = family(v)
    table = est.query_table(q, fam).select("query_id", "q_words", "q_bits", "weights", "weight_total", expr.norm("vec").alias("q_norm"))
    data = sketch(v, fam, encoding="bits").withColumn("words", expr.bits_to_words("bits", fam.m)).select("vec_id", "bits", "words", expr.norm("vec").alias("norm"))
    return _meet(data, table).select(
        "query_id", "vec_id", est.sym("words", "q_words", fam.m).alias("sym"), est.asym("bits", "q_bits", "weights", fam.m).alias("asym"),
        F.col("weight_total").alias("total"), "norm", "q_norm",
    )


def _estimate(family: Callable, column: Callable[[], Column], name: str) -> Callable[[SparkSession, str], DataFrame]:
    """The column is made when the query runs; registering needs no session."""
    return lambda spark, sf_dir: scored(spark, sf_dir, family).select("query_id", "vec_id", r6(column(), name))


def pairs_sql(family_sql: str, value: str, name: str) -> str:
    return f"WITH {o.VECS}, {family_sql}, {o.pairs()} SELECT query_id, vec_id, round({value}, 6) + 0.0 AS {name} FROM p_b"


C = theory.cos_scale(N)
for _name in FAMILIES:
    for _kind in ("sym", "asym"):
        register(f"{_name}_{_kind}", pairs_sql(FAMILY_SQL[_name], _kind, "est"))(_estimate(FAMILIES[_name], lambda k=_kind: F.col(k), "est"))
_mid = f"((1 - {C!r} * asym) + (-1 + {C!r} * (total - asym))) / 2"
_flip = f"CASE WHEN {_mid} >= 0 THEN 1 - {C!r} * asym ELSE -1 + {C!r} * (total - asym) END"
_COS = {
    "cos_sym": (lambda: est.halfspace_to_cos("sym", "sym"), "cos(pi() * sym)"),
    "cos_asym": (lambda: est.halfspace_to_cos("asym", "asym", N), f"1 - {C!r} * asym"),
    "cos_flip": (lambda: est.halfspace_to_cos("asym", "asym", N, "total", True), _flip),
    "cos_mid": (lambda: est.halfspace_to_cos("asym", "asym", N, "total", "mid"), _mid),
}
_norms = ", nr AS (SELECT vec_id, sqrt(list_dot_product(v, v)) AS nv FROM vecs)"
for _name, (_col, _sql) in _COS.items():
    register(f"halfspace_{_name}", pairs_sql(FAMILY_SQL["halfspace"], _sql, "cosine"))(_estimate(FAMILIES["halfspace"], _col, "cosine"))
    if _name != "cos_mid":
        register(
            f"halfspace_l2_{_name[4:]}",
            f"WITH {o.VECS}, {FAMILY_SQL['halfspace']}, {o.pairs()}{_norms} SELECT query_id, p.vec_id, round(sqrt(greatest(a.nv * a.nv + b.nv * b.nv - 2 * ({_sql}) * a.nv * b.nv, 0)), 6) AS l2 "
            "FROM p_b p JOIN nr a ON a.vec_id = p.vec_id JOIN nr b ON b.vec_id = query_id",
        )(_estimate(FAMILIES["halfspace"], lambda c=_col: est.cos_to_l2(c(), "norm", "q_norm"), "l2"))
for _kind in ("sym", "asym"):
    register(
        f"stripe_l2_{_kind}",
        f"WITH {o.VECS}, {FAMILY_SQL['stripe']}, {o.pairs()}, {o.knots(_kind)}, z AS ({o.interpolated(_kind, 'p_b', _kind, 'query_id, vec_id')}) SELECT query_id, vec_id, round(l2, 6) AS l2 FROM z",
    )(_estimate(FAMILIES["stripe"], lambda k=_kind: est.stripe_to_l2(k, WINDOW, k), "l2"))


@register(
    "xor_l1_estimate",
    f"WITH {o.VECS}, {o.xor(2)}, {o.pairs()} SELECT query_id, vec_id, round((SELECT sum(hi - lo) FROM box) * (1 - sqrt(1 - 2 * least(sym, 0.5))) / 2, 6) AS l1 FROM p_b",
)
def xor_l1_estimate(spark: SparkSession, sf_dir: str) -> DataFrame:
    lo, hi = features.box(features.emb64(spark, sf_dir))
    width = sum(h - x for x, h in zip(lo, hi, strict=True))
    return scored(spark, sf_dir, FAMILIES["xor"]).select("query_id", "vec_id", r6(est.xor_to_l1("sym", width, 2), "l1"))


@register("asym_from_table", pairs_sql(FAMILY_SQL["stripe"], "asym", "est"))
def asym_from_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same estimates from the two-values-a-bit table."""
    v, q = _emb(spark, sf_dir)
    fam = stripe_family()
    pairs = _meet(sketch(v, fam, encoding="bits").select("vec_id", "bits"), est.query_table(q, fam).select("query_id", "table"))
    return pairs.select("query_id", "vec_id", r6(est.asym_from_table("bits", "table", M), "est"))


# -- search -----------------------------------------------------------------------------


def _near(df: DataFrame) -> DataFrame:
    return df.select("query_id", "vec_id", r6("d", "d"), F.col("rk").cast("int").alias("rk"))


NEAR_SQL = "SELECT query_id, vec_id, round(d, 6) + 0.0 AS d, rk::INT AS rk FROM "
for _metric in ("l2", "l1", "cos"):
    register(f"exact_knn_{_metric}", f"WITH {o.VECS}, {o.exact(_metric)} {NEAR_SQL}({o.ranked('e', 'd', K)})")(
        lambda spark, sf_dir, metric=_metric: _near(exact_knn(*_emb(spark, sf_dir), K, metric))
    )
STEPS = {"two_step": "sym", "three_step": "sym_asym", "asym_full": "asym_full"}


def packed(vectors: DataFrame, family) -> DataFrame:
    return sketch(vectors, family, encoding="packed", engine="arrow").select("vec_id", "sketch")


def _search(family: str, mode: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v, q = _emb(spark, sf_dir)
        fam = FAMILIES[family](v)
        return _near(filter_search(v, packed(v, fam), q, fam, K, T, T2, mode, METRIC[family]))

    return run


def search_sql(family: str, mode: str) -> str:
    return f"WITH {o.VECS}, {FAMILY_SQL[family]}, {o.pairs()}, {o.shortlist(mode)}, {o.found(METRIC[family])}"


for _family in FAMILIES:
    for _step, _mode in STEPS.items():
        _n = f"filter_{_step}_{_family}" if _step != "asym_full" else f"filter_asym_full_{_family}"
        register(_n, search_sql(_family, _mode) + f" {NEAR_SQL} res")(_search(_family, _mode))


@register("estimate_only_stripe", f"WITH {o.VECS}, {FAMILY_SQL['stripe']}, {o.pairs()} SELECT query_id, vec_id, round(asym, 6) AS d, rk::INT AS rk FROM ({o.ranked('p_b', 'asym', K)})")
def estimate_only_stripe(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    fam = stripe_family()
    return _near(filter_search(v, packed(v, fam), q, fam, K, T, T2, "asym_full", "l2", reranked=False))


_l2_by_norm = f"sqrt(greatest(a.nv * a.nv + b.nv * b.nv - 2 * ({_flip}) * a.nv * b.nv, 0))"


@register(
    "filter_halfspace_l2",
    f"WITH {o.VECS}, {FAMILY_SQL['halfspace']}, {o.pairs()}{_norms}, p2 AS (SELECT query_id, p.vec_id, {_l2_by_norm} AS l2 FROM p_b p JOIN nr a ON a.vec_id = p.vec_id JOIN nr b ON b.vec_id = query_id), "
    f"short AS ({o.ranked('p2', 'l2', T * K)}), {o.found('l2')} {NEAR_SQL} res",
)
def filter_halfspace_l2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half-space sketches and stored norms ranking by an L2 estimate."""
    v, q = _emb(spark, sf_dir)
    fam = half_family()
    sk = sketch(v, fam).select("vec_id", "words", expr.norm("vec").alias("norm"))
    value = est.cos_to_l2(est.halfspace_to_cos("est", "asym", N, "weight_total", True), "norm", "q_norm")
    return _near(filter_native(v, sk, q, fam, K, T, T2, "asym_full", "l2", estimate=value))


@register("filter_native_stripe", search_sql("stripe", "sym_asym") + f" {NEAR_SQL} res")
def filter_native_stripe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three-step search in expressions, the candidates cut by a radius."""
    v, q = _emb(spark, sf_dir)
    fam = stripe_family()
    return _near(filter_native(v, sketch(v, fam).select("vec_id", "words"), q, fam, K, T, T2, "sym_asym", "l2"))


def _stored(mode: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v, q = _emb(spark, sf_dir)
        fam, path = stripe_family(), store.shared_folder(spark)
        store.write_stores(v, fam, path)
        return _near(filter_search(*store.read_stores(spark, path), q, fam, K, T, T2, mode, "l2"))

    return run


for _step, _mode in STEPS.items():
    register(f"stored_{_step}_stripe", search_sql("stripe", _mode) + f" {NEAR_SQL} res")(_stored(_mode))


RP_D = 16
_rp = f"""rp AS (SELECT i, list(g ORDER BY j) AS a FROM (SELECT i, j, {o.gauss('rp')} / sqrt({RP_D}) AS g FROM range({RP_D}) r(i), range({N}) s(j)) GROUP BY i),
  pj AS (SELECT vec_id, list(list_dot_product(a, v) ORDER BY i) AS v FROM vecs, rp GROUP BY vec_id),
  pe AS (SELECT q.vec_id AS query_id, d.vec_id AS vec_id, {o.DISTANCE['l2']} AS est FROM pj q JOIN pj d ON q.vec_id % 100 = 0 AND q.vec_id <> d.vec_id)"""


@register("filter_rp", f"WITH {o.VECS}, {_rp}, short AS ({o.ranked('pe', 'est', T * K)}), {o.found('l2')} {NEAR_SQL} res")
def filter_rp(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    return _near(projection_search(v, q, projections.gaussian_projection(N, RP_D), K, T))


@register("filter_pca")
def filter_pca(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    return _near(projection_search(v, q, projections.fit_pca(v, N, 8), K, T))


@register(
    "pca_variance",
    f"WITH {o.VECS}, c AS (SELECT avg(x) AS mean, avg(x * x) AS sq FROM (SELECT unnest(v) AS x, unnest(range(len(v))) AS dim FROM vecs) GROUP BY dim) SELECT round(sum(sq - mean * mean), 6) AS total_variance FROM c",
)
def pca_variance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The trace of the one-pass covariance."""
    _, _, cov = projections.moments(features.emb64(spark, sf_dir), N)
    return spark.createDataFrame([(round(float(cov.trace()), 6),)], "total_variance double")


@register("search_plan")
def search_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .plans.search import MODES, plan

    v, q = _emb(spark, sf_dir)
    n, nq = v.count(), q.count()
    rows = []
    for mode in MODES:
        p = plan(n, nq, K, T, T2, mode)
        s = measures.search_stats(p, nq, stripe_family(), N)
        rows.append((mode, p.k, p.first, p.second, round(p.first_ratio, 6), round(p.filter_ratio, 6), *map(int, s.values())))
    return spark.createDataFrame(
        rows,
        "mode string, k int, first int, second int, first_ratio double, filter_ratio double, hamming_words long, weight_additions long, exact_distances long, sketch_bytes int, vector_bytes int",
    )


# -- measures -------------------------------------------------------------------------------

_truth = f"truth AS ({o.ranked('e', 'd', K)})"


def _recall_sql() -> str:
    parts, ctes = [], [o.VECS]
    for name in FAMILIES:
        own = FAMILY_SQL[name].replace("_b ", f"_{name} ").replace("f_b", f"f_{name}").replace("g_b", f"g_{name}").replace("r_b", f"r_{name}").replace("c_b", f"c_{name}").replace("  b AS", f"  {name} AS")
        ctes += [own, o.pairs(name), o.exact(METRIC[name], f"e_{name}"), f"t_{name} AS ({o.ranked(f'e_{name}', 'd', K)})"]
        for mode in STEPS.values():
            tag = f"{name}_{mode}"
            short = o.shortlist(mode, name).replace("short AS", f"s_{tag} AS").replace("first AS", f"x_{tag} AS").replace("FROM first", f"FROM x_{tag}")
            ctes += [short, f"w_{tag} AS ({o.ranked(f'(SELECT e.* FROM e_{name} e JOIN s_{tag} USING (query_id, vec_id))', 'd', K)})"]
            parts.append(f"SELECT '{tag}' AS method, round(count(*) / (SELECT count(*) FROM t_{name}), 6) AS recall FROM w_{tag} JOIN t_{name} USING (query_id, vec_id)")
    ctes += [_rp, f"s_rp AS ({o.ranked('pe', 'est', T * K)})", f"w_rp AS ({o.ranked('(SELECT e.* FROM e_stripe e JOIN s_rp USING (query_id, vec_id))', 'd', K)})"]
    parts.append("SELECT 'rp' AS method, round(count(*) / (SELECT count(*) FROM t_stripe), 6) AS recall FROM w_rp JOIN t_stripe USING (query_id, vec_id)")
    return "WITH " + ", ".join(ctes) + " " + " UNION ALL ".join(parts)


def _recalls(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    fams = {name: f(v) for name, f in FAMILIES.items()}
    return ex.recall_by_method(v, q, fams, K, T, T2, METRIC, projections.gaussian_projection(N, RP_D))


@register("recall_by_method", _recall_sql())
def recall_by_method(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _recalls(spark, sf_dir).select("method", r6("recall", "recall"))


@register(
    "recall_at_rank",
    search_sql("stripe", "sym_asym") + f", {_truth}, h AS (SELECT res.rk, (truth.vec_id IS NOT NULL)::INT AS hit FROM res LEFT JOIN truth USING (query_id, vec_id)), "
    "s AS (SELECT rk, sum(hit) AS hits FROM h GROUP BY rk) SELECT rk::INT AS rk, round(sum(hits) OVER (ORDER BY rk) / (SELECT count(*) FROM truth), 6) AS recall FROM s",
)
def recall_at_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    got = _search("stripe", "sym_asym")(spark, sf_dir)
    return measures.recall_at_rank(got, exact_knn(v, q, K), K).select("rk", r6("recall", "recall"))


@register(
    "recall_rollup",
    f"WITH r AS ({_recall_sql()}) SELECT split_part(method, '_', 1) AS family, CASE WHEN grouping(method) = 1 THEN 'all' ELSE method END AS method, round(avg(recall), 6) AS recall FROM r GROUP BY ROLLUP (split_part(method, '_', 1), method)",
)
def recall_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _recalls(spark, sf_dir).select(F.split_part("method", F.lit("_"), F.lit(1)).alias("family"), F.col("method").alias("m"), F.round("recall", 6).alias("r"))
    out = rows.rollup("family", "m").agg(F.avg("r").alias("recall"), F.grouping("m").alias("g"))
    return out.select("family", F.when(F.col("g") == 1, "all").otherwise(F.col("m")).alias("method"), r6("recall", "recall"))


@register(
    "recall_cube",
    f"WITH r AS ({_recall_sql()}) SELECT split_part(method, '_', 1) AS family, CASE WHEN method LIKE '%asym%' THEN 'asym' ELSE 'sym' END AS estimator, round(avg(recall), 6) AS recall, count(*)::BIGINT AS n FROM r GROUP BY CUBE (split_part(method, '_', 1), CASE WHEN method LIKE '%asym%' THEN 'asym' ELSE 'sym' END)",
)
def recall_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _recalls(spark, sf_dir).select(F.split_part("method", F.lit("_"), F.lit(1)).alias("family"), F.when(F.col("method").contains("asym"), "asym").otherwise("sym").alias("estimator"), F.round("recall", 6).alias("r"))
    return rows.cube("family", "estimator").agg(F.avg("r").alias("a"), F.count("*").alias("n")).select("family", "estimator", r6("a", "recall"), "n")


@register("missed_neighbours", search_sql("stripe", "sym") + f", {_truth} SELECT query_id, vec_id, rk::INT AS rk FROM truth ANTI JOIN res USING (query_id, vec_id)")
def missed_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    got = _search("stripe", "sym")(spark, sf_dir)
    return exact_knn(v, q, K).join(got, ["query_id", "vec_id"], "left_anti").select("query_id", "vec_id", F.col("rk").cast("int").alias("rk"))


@register("hits", search_sql("stripe", "sym") + f", {_truth} SELECT query_id, vec_id FROM truth INTERSECT SELECT query_id, vec_id FROM res")
def hits(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    got = _search("stripe", "sym")(spark, sf_dir)
    return exact_knn(v, q, K).select("query_id", "vec_id").intersect(got.select("query_id", "vec_id"))


ALL_PAIRS = f"(SELECT a.vec_id AS id_a, b.vec_id AS id_b, {o.DISTANCE['l2'].replace('d.v', 'a.v').replace('q.v', 'b.v')} AS d_true FROM vecs a JOIN vecs b ON a.vec_id < b.vec_id)"
MOST_PAIRS, BIN, CUTOFF = 100_000, 0.1, 1.35


def pair_sql(cutoff: float | str | None = None, count: int = MOST_PAIRS) -> str:
    """CTE `pr`, by the rule of measures.sample_pairs."""
    held = f"held AS (SELECT * FROM vecs WHERE {o.u1('pairs-node', 'vec_id')} < {measures.NODES}.0 / (SELECT count(*) FROM vecs))"
    pairs = ALL_PAIRS.replace("FROM vecs a JOIN vecs b", "FROM held a JOIN held b")
    if cutoff:
        return f"{held}, pr AS (SELECT * FROM {pairs} WHERE d_true <= {cutoff} ORDER BY md5('pairs|' || id_a || '|' || id_b), id_a, id_b LIMIT {count})"
    return f"{held}, pr AS (SELECT * FROM {pairs} WHERE {o.u('pairs', 'id_a', 'id_b')} < (SELECT {count}.0 / greatest(1.0, count(*) * (count(*) - 1) / 2) FROM held))"


def _pairs(spark: SparkSession, sf_dir: str, cutoff: float | None = None, count: int = MOST_PAIRS) -> DataFrame:
    return measures.sample_pairs(features.emb64(spark, sf_dir), count, max_distance=cutoff)


@register("pairs_in_range", f"WITH {o.VECS}, {pair_sql(CUTOFF, 1000)} SELECT id_a, id_b, round(d_true, 6) AS d_true FROM pr")
def pairs_in_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(spark, sf_dir, CUTOFF, 1000).select("id_a", "id_b", r6("d_true", "d_true"))


@register("distance_histogram", f"WITH {o.VECS}, {pair_sql()} SELECT floor(d_true / {BIN})::INT AS bin, count(*)::BIGINT AS n FROM pr GROUP BY 1")
def distance_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.distance_histogram(_pairs(spark, sf_dir), BIN)


def _estimates(spark: SparkSession, sf_dir: str, pairs: DataFrame) -> DataFrame:
    v = features.emb64(spark, sf_dir)
    rows = ex.with_sketches(pairs.select("id_a", "id_b", "d_true"), v, stripe_family(), half_family())
    return ex.pair_estimates(rows, v, ex.l2_methods(stripe_family(), half_family()))


def estimates_sql(pairs: str) -> str:
    """CTEs down to `es` (method, d_true, d_est), as experiments.l2_methods says."""
    s, h = o.stripe(name="sb"), o.half(name="hb")

    def meet(name: str) -> str:
        return f"m_{name} AS (SELECT id_a, id_b, any_value(d_true) AS d_true, sum((a.bt <> b.bt)::INT) / {float(M)} AS sym, sum(CASE WHEN a.bt <> b.bt THEN a.w ELSE 0 END) / {float(M)} AS asym, sum(a.w) / {float(M)} AS total FROM pr JOIN {name} a ON a.vec_id = id_a JOIN {name} b ON b.vec_id = id_b AND a.i = b.i GROUP BY id_a, id_b)"

    def by_norm(c: str, method: str) -> str:
        return f"SELECT '{method}' AS method, d_true, sqrt(greatest(a.nv * a.nv + b.nv * b.nv - 2 * ({c}) * a.nv * b.nv, 0)) AS d_est FROM m_hb JOIN nr a ON a.vec_id = id_a JOIN nr b ON b.vec_id = id_b"

    arms = [f"SELECT 'stripe_{k}' AS method, d_true, l2 AS d_est FROM ({o.interpolated(k, 'm_sb', k, 'd_true')})" for k in ("sym", "asym")]
    arms += [by_norm("cos(pi() * sym)", "halfspace_sym"), by_norm(_flip, "halfspace_asym")]
    return f"WITH {o.VECS}, {pairs}, {s}, {h}, {meet('sb')}, {meet('hb')}{_norms}, {o.knots('sym')}, {o.knots('asym')}, es AS ({' UNION ALL '.join(arms)})"


@register("mse_by_bin_l2", estimates_sql(pair_sql()) + f" SELECT method, floor(d_true / {BIN})::INT AS bin, count(*)::BIGINT AS n, round(avg((d_est - d_true) * (d_est - d_true)), 6) AS mse FROM es GROUP BY 1, 2")
def mse_by_bin_l2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.mse_by_bin(_estimates(spark, sf_dir, _pairs(spark, sf_dir)), BIN).select("method", "bin", "n", r6("mse", "mse"))


@register("bias_by_bin", estimates_sql(pair_sql()) + f" SELECT method, floor(d_true / {BIN})::INT AS bin, round(avg(d_est - d_true), 6) + 0.0 AS bias FROM es GROUP BY 1, 2")
def bias_by_bin(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.mse_by_bin(_estimates(spark, sf_dir, _pairs(spark, sf_dir)), BIN).select("method", "bin", r6("bias", "bias"))


@register("mse_near_range", estimates_sql(pair_sql(CUTOFF, 1000)) + " SELECT method, 8::INT AS bytes, count(*)::BIGINT AS n, round(avg((d_est - d_true) * (d_est - d_true)), 6) AS mse FROM es GROUP BY 1")
def mse_near_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _estimates(spark, sf_dir, _pairs(spark, sf_dir, CUTOFF, 1000)).withColumn("bytes", F.lit(M // 8))
    return measures.mse_by_size(rows, CUTOFF).select("method", "bytes", "n", r6("mse", "mse"))


@register("projection_bias")
def projection_bias(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = features.emb64(spark, sf_dir)
    return ex.projection_bias(v, _pairs(spark, sf_dir), N, 8, BIN).select("method", "bin", "n", r6("mse", "mse"), r6("bias", "bias"))


curves.register_all(register)


@register("window_sweep")
def window_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    return ex.tune_window(v, q, N, 128, K, T).select("factor", r6("window", "window"), "mode", r6("recall", "recall"))


def _sweep(spark: SparkSession, sf_dir: str, name: str, options: list[tuple], mode: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    fam, truth, out = stripe_family(), exact_knn(v, q, K), None
    sk = packed(v, fam)
    for t, t2 in options:
        got = measures.recall(filter_search(v, sk, q, fam, K, t, t2, mode), truth, K)
        part = got.select(F.lit(t if name == "t" else t2).alias(name), F.lit(mode).alias("mode"), r6("recall", "recall"))
        out = part if out is None else out.unionAll(part)
    return out


@register("filter_ratio_sweep")
def filter_ratio_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sweep(spark, sf_dir, "t", [(t, 1) for t in (1, 2, 5, 10)], "sym")


@register("three_step_sweep")
def three_step_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    full = _sweep(spark, sf_dir, "t2", [(T, 0)], "asym_full")
    return _sweep(spark, sf_dir, "t2", [(T, t2) for t2 in (1, 2, 4, 10)], "sym_asym").unionAll(full)


# -- theory -----------------------------------------------------------------------------------


@register("theory_stripe_curve")
def theory_stripe_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected sketch distances at the middle of each bin of true distances between the
    queries and all rows, and the pairs there; t counts windows."""
    found = ex.pair_histogram(*_emb(spark, sf_dir), "l2", BIN)
    expected = ex.stripe_curve(1.0, tuple((b + 0.5) * BIN / WINDOW for b in found))
    rows = [(b, n, round(t, 6), round(sym, 6), round(asym, 6)) for (b, n), (t, sym, asym) in zip(found.items(), expected, strict=True)]
    return spark.createDataFrame(rows, "bin int, n long, t double, sym double, asym double")


@register("theory_cos_mse")
def theory_cos_mse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected errors at the middle of each bin of true cosines between the queries and
    all rows, and the pairs there."""
    found = ex.pair_histogram(*_emb(spark, sf_dir), "cos", BIN)
    errors = theory.mse_curve(N, M, [(b + 0.5) * BIN for b in found])
    rows = [(b, n, *(round(x, 6) for x in r)) for (b, n), r in zip(found.items(), errors, strict=True)]
    return spark.createDataFrame(rows, "bin int, n long, cosine double, sym double, asym double, flip double")


@register("stripe_curve_measured", f"WITH {o.VECS}, {FAMILY_SQL['stripe']}, {o.pairs()}, {o.exact('l2')} SELECT floor(d / 0.1)::INT AS bin, count(*)::BIGINT AS n, round(avg(sym), 6) AS sym, round(avg(asym), 6) AS asym FROM p_b JOIN e USING (query_id, vec_id) GROUP BY 1")
def stripe_curve_measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, q = _emb(spark, sf_dir)
    near = _meet(v, q.select("query_id", F.col("vec").alias("q_vec")))  # the distance of each pair, none ranked
    true = near.select("query_id", "vec_id", expr.l2("vec", "q_vec").alias("d"))
    rows = scored(spark, sf_dir, FAMILIES["stripe"]).join(true, ["query_id", "vec_id"])
    return rows.groupBy(F.floor(F.col("d") / 0.1).cast("int").alias("bin")).agg(F.count("*").alias("n"), r6(F.avg("sym"), "sym"), r6(F.avg("asym"), "asym"))


MAP_SQL = "SELECT '{f}' AS family, vec_id, round(v[1], 6) AS x, round(v[2], 6) AS y, bt::INT AS bit FROM {b} JOIN vecs USING (vec_id) WHERE i = 0"


@register(
    "partition_maps",
    f"WITH {o.VECS.replace('embedding::DOUBLE[]', 'embedding[1:2]::DOUBLE[]')}, {o.stripe(8, 0.2, 'map', 'sb', 2)}, {o.half(8, 'map', 'hb', 2)}, {o.xor(3, 8, 'map', name='xb')} "
    + " UNION ALL ".join(MAP_SQL.format(f=f, b=b) for f, b in (("stripe", "sb"), ("halfspace", "hb"), ("xor", "xb"))),
)
def partition_maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first two parts of every vector, and the side of each family on which they lie."""
    v = features.emb64(spark, sf_dir)
    lo, hi = features.box(v)
    fams = {"stripe": StripeFamily(2, 8, "map", window=0.2), "halfspace": HalfspaceFamily(2, 8, "map"), "xor": XorThresholdFamily(lo[:2], hi[:2], 8, 3, "map")}
    return ex.partition_map(v, fams).select("family", "vec_id", r6("x", "x"), r6("y", "y"), "bit")


# -- other vector sets --------------------------------------------------------------------------


def _cells(load: Callable) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = load(spark, sf_dir).select("vec_id", F.posexplode("vec").alias("dim", "x"))
        return v.where("x <> 0").select("vec_id", "dim", r6("x", "x"))

    return run


def words_sql(source: str, unit: bool = True) -> str:
    return f"""WITH t AS ({source}), w AS (SELECT vec_id, unnest(string_split(lower(text), ' ')) AS w FROM t),
  c AS (SELECT vec_id, {o.bucket('w')} AS dim, count(*) AS c FROM w WHERE w <> '' GROUP BY 1, 2)
  SELECT vec_id, dim::INT AS dim, round(c / sqrt(sum(c * c) OVER (PARTITION BY vec_id)), 6) AS x FROM c"""


register("doc_vectors", words_sql("SELECT doc_id AS vec_id, text FROM documents"))(_cells(features.doc128))
register("bench_vectors", words_sql("SELECT item_id AS vec_id, text FROM benchmark"))(_cells(features.bench128))
register("page_vectors", words_sql("SELECT page_id AS vec_id, regexp_replace(html, '<[^>]*>', ' ', 'g') AS text FROM pages"))(_cells(features.page128))
register(
    "trigram_vectors",
    f"""WITH l AS (SELECT doc_id AS vec_id, string_split(lower(text), '') AS c FROM documents), w AS (SELECT vec_id, unnest(list_transform(range(1, len(c) - 1), lambda i: c[i] || c[i + 1] || c[i + 2])) AS w FROM l WHERE len(c) >= 3),
  n AS (SELECT vec_id, w, count(*) AS k FROM w GROUP BY 1, 2), c AS (SELECT vec_id, {o.bucket('w')} AS dim, sum(k)::BIGINT AS c FROM n GROUP BY 1, 2)
  SELECT vec_id, dim::INT AS dim, round(c / sqrt(sum(c * c) OVER (PARTITION BY vec_id)), 6) AS x FROM c""",
)(_cells(features.tri128))
register(
    "lineitem_vectors",
    """WITH v AS (SELECT l_orderkey * 8 + l_linenumber AS vec_id, unnest([l_quantity / 50, l_extendedprice / 110000, l_discount / 0.1, l_tax / 0.08]) AS x, unnest(range(4)) AS dim FROM lineitem)
  SELECT vec_id, dim::INT AS dim, round(x, 6) AS x FROM v WHERE x <> 0""",
)(_cells(features.li4))
register(
    "cust_vectors",
    """SELECT o_custkey AS vec_id, ((year(o_orderdate) - 1995) * 5 + substr(o_orderpriority, 1, 1)::INT - 1)::INT AS dim, count(*)::DOUBLE AS x FROM orders
  WHERE o_custkey IN (SELECT c_custkey FROM customer) AND year(o_orderdate) BETWEEN 1995 AND 2001 GROUP BY 1, 2""",
)(_cells(features.cust35))
register(
    "user_vectors",
    """WITH e AS (SELECT user_id, greatest(0, least(31, floor((epoch(date_trunc('second', ts)) - epoch(TIMESTAMP '2024-01-01')) / 81000.0)))::BIGINT AS s, event_type, value FROM events),
  c AS (SELECT user_id, s, count(*) FILTER (event_type = 'click') AS k0, count(*) FILTER (event_type = 'view') AS k1, count(*) FILTER (event_type = 'purchase') AS k2, count(*) FILTER (event_type = 'signup') AS k3,
    count(*) FILTER (event_type = 'error') AS k4, avg(value) AS m FROM e GROUP BY 1, 2), u AS (SELECT user_id, s, unnest([k0, k1, k2, k3, k4, m]::DOUBLE[]) AS x, unnest(range(6)) AS p FROM c)
  SELECT user_id AS vec_id, (s * 6 + p)::INT AS dim, round(x, 6) AS x FROM u WHERE x <> 0""",
)(_cells(features.user192))


@register("conv_vectors")
def conv_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _cells(features.conv192)(spark, sf_dir)


@register("bench_to_doc_search")
def bench_to_doc_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The document nearest to each benchmark passage, by three-step half-space search."""
    docs = features.doc128(spark, sf_dir).select((F.col("vec_id") + 1).alias("vec_id"), "vec")
    queries = features.bench128(spark, sf_dir).select((-F.col("vec_id") - 1).alias("query_id"), "vec")
    fam = HalfspaceFamily(128, 256, "half")
    got = filter_search(docs, packed(docs, fam), queries, fam, 5, 20, 10, "sym_asym", "cos")
    return got.select((-F.col("query_id") - 1).alias("item_id"), (F.col("vec_id") - 1).alias("doc_id"), r6("d", "d"), "rk")


FEATURE_SQL = "count(*)::BIGINT AS n, round(sum(value), 6) AS total"


@register("stream_user_windows", f"SELECT user_id, epoch(time_bucket(INTERVAL 1 DAY, ts))::BIGINT AS start, {FEATURE_SQL} FROM events GROUP BY 1, 2")
def stream_user_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = windowed_vectors(features.table(spark, sf_dir, "events"))
    return v.select("user_id", F.unix_timestamp("start").alias("start"), F.col("vec")[0].cast("long").alias("n"), r6(F.col("vec")[1], "total"))


@register(
    "stream_user_sessions",
    "WITH o AS (SELECT user_id, ts, value, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events), s AS (SELECT *, sum(CASE WHEN p IS NULL OR ts - p >= INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM o) "
    "SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, count(*)::BIGINT AS n, round(sum(value), 6) AS total FROM s GROUP BY user_id, k",
)
def stream_user_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = session_vectors(features.table(spark, sf_dir, "events"))
    return v.select("user_id", F.unix_timestamp("start").alias("start"), F.col("vec")[0].cast("long").alias("n"), r6(F.col("vec")[1], "total"))


# -- relational tools around the methods ------------------------------------------------------------


@register(
    "recall_grouping_sets",
    f"WITH r AS ({_recall_sql()}) SELECT split_part(method, '_', 1) AS family, CASE WHEN method LIKE '%asym%' THEN 'asym' ELSE 'sym' END AS estimator, round(avg(recall), 6) AS recall, count(*)::BIGINT AS n FROM r "
    "GROUP BY GROUPING SETS ((split_part(method, '_', 1)), (CASE WHEN method LIKE '%asym%' THEN 'asym' ELSE 'sym' END))",
)
def recall_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean recall by family, and by estimator."""
    rows = _recalls(spark, sf_dir).select(F.split_part("method", F.lit("_"), F.lit(1)).alias("family"), F.when(F.col("method").contains("asym"), "asym").otherwise("sym").alias("estimator"), F.round("recall", 6).alias("r"))
    got = rows.groupingSets([["family"], ["estimator"]], "family", "estimator").agg(F.avg("r").alias("a"), F.count("*").alias("n"))
    return got.select("family", "estimator", r6("a", "recall"), "n")


@register(
    "recall_pivot",
    curves.curve_l2_sql("emb64") + " SELECT method, mode, " + ", ".join(f"max(recall) FILTER (bytes = {s}) AS b{s}" for s in curves.SIZES) + " FROM curve GROUP BY method, mode",
)
def recall_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recall curves laid out with a column for each size."""
    rows = curves._rounded(curves.curve_l2(spark, sf_dir, "emb64"))
    wide = rows.groupBy("method", "mode").pivot("bytes", list(curves.SIZES)).agg(F.max("recall"))
    return wide.select("method", "mode", *[F.col(str(s)).alias(f"b{s}") for s in curves.SIZES])


@register(
    "events_before_orders",
    """SELECT e.user_id, e.event_id, max(p.event_id) AS before FROM events e JOIN events p ON p.user_id = e.user_id AND (p.ts < e.ts OR (p.ts = e.ts AND p.event_id < e.event_id)) AND p.event_type = 'view'
  AND NOT EXISTS (SELECT 1 FROM events z WHERE z.user_id = e.user_id AND z.event_type = 'view' AND (z.ts < e.ts OR (z.ts = e.ts AND z.event_id < e.event_id)) AND (z.ts > p.ts OR (z.ts = p.ts AND z.event_id > p.event_id)))
  WHERE e.event_type = 'purchase' GROUP BY 1, 2""",
)
def events_before_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As-of join: each purchase with its user's latest view before it, by one window."""
    from pyspark.sql import Window

    order = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(order)
    got = features.table(spark, sf_dir, "events").withColumn("before", seen)
    return got.where("event_type = 'purchase' AND before IS NOT NULL").select("user_id", "event_id", "before")


@register(
    "neighbour_gaps",
    f"WITH {o.VECS}, {o.exact('l2')}, k AS ({o.ranked('e', 'd', K)}) SELECT query_id, rk::INT AS rk, round(d - lag(d) OVER (PARTITION BY query_id ORDER BY rk), 6) + 0.0 AS gap, ntile(2) OVER (PARTITION BY query_id ORDER BY rk)::INT AS half FROM k",
)
def neighbour_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How far each neighbour lies past the one before it."""
    from pyspark.sql import Window

    order = Window.partitionBy("query_id").orderBy("rk")
    near = exact_knn(*_emb(spark, sf_dir), K)
    return near.select("query_id", F.col("rk").cast("int").alias("rk"), r6(F.col("d") - F.lag("d").over(order), "gap"), F.ntile(2).over(order).alias("half"))


@register(
    "distance_bands",
    f"WITH {o.VECS}, {o.exact('l2')}, g AS (SELECT i AS band, 0.2 * i AS lo, 0.2 * (i + 1) AS hi FROM range(10) r(i)) SELECT band::INT AS band, count(*)::BIGINT AS n FROM e JOIN g ON d >= lo AND d < hi GROUP BY 1",
)
def distance_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Range join of distances with a short table of bands."""
    v, q = _emb(spark, sf_dir)
    pairs = _meet(v, q.select("query_id", F.col("vec").alias("q_vec"))).select(expr.l2("vec", "q_vec").alias("d"))
    bands = spark.range(10).select(F.col("id").cast("int").alias("band"), (F.lit(0.2) * F.col("id")).alias("lo"), (F.lit(0.2) * (F.col("id") + 1)).alias("hi"))
    return pairs.join(F.broadcast(bands), (F.col("d") >= F.col("lo")) & (F.col("d") < F.col("hi"))).groupBy("band").agg(F.count("*").alias("n"))
