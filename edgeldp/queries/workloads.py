"""Queries: the experiment workloads on the given tables.

A sweep draws one uniform for each pair and uses it for every budget and
method; this is for experiments only, since releases of one user at different
budgets need draws of their own.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from ..functions import formulas as f
from ..graph import LdpGraph
from ..operators import baselines, centrality, clustering, community, measures, modularity, perturb, similarity
from ..plans import budget, pipeline, spec
from ..session import cut
from ..sources import builders
from . import sql as s
from .base import E1, PRF, customer, fifths, planted, query, r6, supplier
from .collection import CUS, SUP, limits, refined
from .estimates import bits_cc, dedicated_sql, framework_cc, random_sets, sets_sql, split_sql
from .estimates import _CC as CC_SQL

EPS = (2.0, 4.0, 8.0)


def _union(frames):
    return reduce(lambda a, b: a.unionByName(b), frames)


def _kept(g: LdpGraph) -> LdpGraph:
    """The same graph, written once: sweeps read it many times."""
    return LdpGraph(cut(g.nodes), cut(g.edges))


def _error(truth, estimate):
    return measures.mse(truth, estimate, "rank")


#: The parts that all clustering workloads share: truth and the error of an estimate.
_TRUTH = SUP + s.triangles("edges", "tri") + CC_SQL


def _mse_sql(body: str, value: str) -> str:
    return f"SELECT avg(pow(cc.cc - e.cc, 2)) FROM cc JOIN (SELECT rank, {value} AS cc FROM degrees LEFT JOIN otri USING (rank) CROSS JOIN size) e USING (rank)"


def _fixed_runs(alphas: dict[str, float]) -> str:
    parts = []
    for name, alpha in alphas.items():
        for eps in EPS:
            body = _TRUTH + split_sql(eps, alpha)
            parts.append(f"SELECT '{name}' AS method, {eps}::DOUBLE AS eps, round(({s.with_(body)} {_mse_sql(body, framework_cc(alpha * eps))}), 6) AS mse")
    return " UNION ALL ".join(parts)


@query("w2_alpha_cc", _fixed_runs({"0.3": 0.3, "0.5": 0.5, "0.7": 0.7, "0.9": 0.9}))
def w2_alpha_cc(spark, d):
    """Clustering error for constant shares."""
    g = _kept(supplier(spark, d))
    truth = cut(clustering.exact(g))
    rows = []
    for alpha in (0.3, 0.5, 0.7, 0.9):
        for eps in EPS:
            r = pipeline.collect(g, eps, allocation=alpha, prf=PRF)
            rows.append(_error(truth, pipeline.estimate_clustering(r, kernel="wedges")).select(F.lit(str(alpha)).alias("method"), F.lit(eps).alias("eps"), r6("mse")))
    return _union(rows)


def cc_errors(spark, d, names, eps_list, groups=4):
    """graph, method, eps, mse of the framework, both baselines and of predicting 0."""
    rows = []
    for name in names:
        g = _kept(builders.REGISTRY[name](spark, d))
        truth = cut(clustering.exact(g))
        rows.append(baselines.uniform_error_floor(truth).select(F.lit(name).alias("graph"), F.lit("zero").alias("method"), F.lit(0.0).alias("eps"), r6("mse")))
        for eps in eps_list:
            framework = pipeline.estimate_clustering(pipeline.collect(g, eps, prf=PRF))
            bits = baselines.bits_only_clustering(g, eps, PRF)
            made = clustering.exact(baselines.synthetic_graph(g, eps, groups, prf=PRF))
            for method, estimate in (("framework", framework), ("bits_only", bits), ("synthetic", made)):
                rows.append(_error(truth, estimate).select(F.lit(name).alias("graph"), F.lit(method).alias("method"), F.lit(eps).alias("eps"), r6("mse")))
    return _union(rows)


@query("w1_cc_mse")
def w1_cc_mse(spark, d):
    return cc_errors(spark, d, ("supplier_clearance",), (2.0, 6.0))


@query("w1_bits_only", " UNION ALL ".join(f"SELECT {e}::DOUBLE AS eps, round(({s.with_(_TRUTH, s.reports(e, 1.0), s.triangles('obs_edges', 'otri'))} {_mse_sql('', bits_cc(e))}), 6) AS mse" for e in EPS))
def w1_bits_only(spark, d):
    g = _kept(supplier(spark, d))
    truth = cut(clustering.exact(g))
    return _union([_error(truth, baselines.bits_only_clustering(g, e, PRF, kernel="wedges")).select(F.lit(e).alias("eps"), r6("mse")) for e in EPS])


@query("w2b_alpha_mod", " UNION ALL ".join(f"SELECT {a}::DOUBLE AS alpha, {e}::DOUBLE AS eps, q FROM ({s.with_(SUP, s.reports(a * e, (1 - a) * e), s.SUPPLIER_MEMBERS, s.modularity('obs_edges', 'degrees', 'd_star', s.debias('l', 'n_c * (n_c - 1) / 2.0', a * e)))} SELECT round(sum(q_c), 6) AS q FROM q)" for a in (0.3, 0.9) for e in EPS))
def w2b_alpha_mod(spark, d):
    g = _kept(supplier(spark, d))
    rows = []
    for alpha in (0.3, 0.9):
        for eps in EPS:
            r = pipeline.collect(g, eps, "modularity", alpha, PRF)
            rows.append(modularity.total(pipeline.estimate_modularity(r, fifths(g))).select(F.lit(alpha).alias("alpha"), F.lit(eps).alias("eps"), r6("q")))
    return _union(rows)


@query("w2_alpha_cc_optimal")
def w2_alpha_cc_optimal(spark, d):
    """Clustering error for the optimal shares, beside those of w2_alpha_cc."""
    g = _kept(supplier(spark, d))
    truth = cut(clustering.exact(g))
    runs = [(eps, pipeline.collect(g, eps, allocation="optimal", prf=PRF)) for eps in EPS]
    return _union([_error(truth, pipeline.estimate_clustering(r, kernel="wedges")).select(F.lit("optimal").alias("method"), F.lit(eps).alias("eps"), r6("mse")) for eps, r in runs])


@query("w2b_alpha_mod_more")
def w2b_alpha_mod_more(spark, d):
    """Modularity for the shares that w2b_alpha_mod leaves out."""
    g = _kept(supplier(spark, d))
    rows = []
    for alpha in (0.5, 0.7, "optimal"):
        for eps in EPS:
            r = pipeline.collect(g, eps, "modularity", alpha, PRF)
            rows.append(modularity.total(pipeline.estimate_modularity(r, fifths(g))).select(F.lit(str(alpha)).alias("method"), F.lit(eps).alias("eps"), r6("q")))
    return _union(rows)


@query("w3_mod_re")
def w3_mod_re(spark, d):
    """Relative error of the total modularity of the communities that the true graph has."""
    g = _kept(customer(spark, d))
    members = cut(community.detect(g.nodes, g.edges, g.degrees(), "d"))
    truth = modularity.total(modularity.exact(g, members)).first()[0]
    rows = []
    for eps in (2.0, 6.0):
        framework = pipeline.estimate_modularity(pipeline.collect(g, eps, "modularity", prf=PRF), members)
        bits = baselines.bits_only_modularity(g, members, eps, PRF)
        made = modularity.exact(baselines.synthetic_graph(g, eps, 4, prf=PRF), members)
        for method, q in (("framework", framework), ("bits_only", bits), ("synthetic", made)):
            rows.append(modularity.total(q).select(F.lit(method).alias("method"), F.lit(eps).alias("eps"), r6(measures.relative_error(F.lit(float(truth)), F.col("q")), "re")))
    return _union(rows)


@query("w4_partition")
def w4_partition(spark, d):
    """Agreement of the communities found from reports, and in synthetic graphs, with those of the true graph."""
    g = _kept(customer(spark, d))
    truth = cut(community.detect(g.nodes, g.edges, g.degrees(), "d"))
    rows = []
    for eps in (5.0, 8.0):
        r = pipeline.collect(g, eps, "modularity", prf=PRF)
        made = baselines.synthetic_graph(g, eps, 4, prf=PRF)
        partitions = (
            ("framework", community.detect(r.nodes, r.edges, r.degrees, "d_star", r.plan.bits)),
            ("synthetic", community.detect(made.nodes, made.edges, made.degrees(), "d")),
        )
        for method, found in partitions:
            found = cut(found)
            rows.append(measures.ari(truth, found).crossJoin(measures.ami(truth, found)).select(F.lit(method).alias("method"), F.lit(eps).alias("eps"), r6("ari"), r6("ami")))
    return _union(rows)


@query("w5_sizes")
def w5_sizes(spark, d):
    g = _kept(customer(spark, d))
    rows = [community.sizes(community.detect(g.nodes, g.edges, g.degrees(), "d")).withColumn("source", F.lit("truth"))]
    for eps in (8, 1):
        r = pipeline.collect(g, float(eps), "modularity", prf=PRF)
        rows.append(community.sizes(community.detect(r.nodes, r.edges, r.degrees, "d_star", r.plan.bits)).withColumn("source", F.lit(f"eps {eps}")))
    return _union(rows)


#: Sets of each size, and the sizes as shares of all nodes.
SETS, SHARES = 500, {"small": 0.05, "large": 0.2}


def _truth_sql(edges: str = "edges", degrees: str = "deg") -> str:
    """The table ``truth`` like ``q`` of the true graph, for the same members."""
    return s.modularity(edges, degrees, "d", "l::DOUBLE").replace("inner_l", "inner_true").replace("mass", "mass_true").replace("q AS (", "truth AS (")


def _set_errors(size: str, method: str, eps: float, value: str) -> str:
    q = s.modularity("obs_edges", "degrees", value, s.debias("l", "n_c * (n_c - 1) / 2.0", eps))
    body = s.with_(SUP, s.reports(eps, 1.0), sets_sql(SETS, SHARES[size], size), q, _truth_sql())
    return f"SELECT '{size}' AS size, '{method}' AS method, sets, mean_re, median_re FROM ({body} SELECT count(*) AS sets, round(avg(re), 6) AS mean_re, round(quantile_cont(re, 0.5), 6) AS median_re FROM (SELECT abs(t.q_c - q.q_c) / abs(t.q_c) AS re FROM truth t JOIN q USING (community) WHERE abs(t.q_c) > 1e-9))"


@query("w6_random_comm", " UNION ALL ".join(_set_errors(size, *how) for size in SHARES for how in (("framework", E1, "d_star"), ("bits_only", E1 + 1.0, "d_bits"))))
def w6_random_comm(spark, d):
    """Relative error of the modularity of overlapping random communities, small and large, by method at a budget of 4."""
    g, edges, degrees = refined(spark, d)
    edges, degrees = cut(edges), cut(degrees)
    bits, bit_degrees = baselines.bits_only_reports(g, E1 + 1.0, PRF)
    rows = []
    for size, share in SHARES.items():
        members = cut(random_sets(g.nodes, SETS, share, size))
        truth = modularity.exact(g, members).select("community", F.col("q_c").alias("truth")).where(F.abs("truth") > 1e-9)
        for method, q in (("framework", modularity.estimate(edges, degrees, members, E1)), ("bits_only", modularity.estimate(bits, bit_degrees, members, E1 + 1.0, "d_bits"))):
            errors = q.join(truth, "community").select(measures.relative_error(F.col("truth"), F.col("q_c")).alias("re"))
            rows.append(errors.agg(F.lit(size).alias("size"), F.lit(method).alias("method"), F.count(F.lit(1)).alias("sets"), r6(F.avg("re"), "mean_re"), r6(F.expr("percentile(re, 0.5)"), "median_re")))
    return _union(rows)


_KB = "CASE method WHEN 'bits_only' THEN (n // 2) / 8.0 WHEN 'framework' THEN (n // 2) / 8.0 + 2 ELSE n * 6 / 8.0 END / 1000.0"


@query("w7_uplink", f"SELECT graph, method, round({_KB}, 6)::DOUBLE AS kb FROM (SELECT 'supplier_clearance' AS graph, count(*) AS n FROM supplier UNION ALL SELECT 'customer_affinity', count(*) FROM customer UNION ALL SELECT 'part_copurchase', count(*) FROM part UNION ALL SELECT 'document_overlap', count(*) FROM documents), (VALUES ('framework'), ('bits_only'), ('synthetic')) v(method)")
def w7_uplink(spark, d):
    sizes = _union([builders.table(spark, d, t).agg(F.lit(name).alias("graph"), F.count(F.lit(1)).alias("n")) for name, t in (("supplier_clearance", "supplier"), ("customer_affinity", "customer"), ("part_copurchase", "part"), ("document_overlap", "documents"))])
    return _union([sizes.select("graph", F.lit(m).alias("method"), r6(measures.uplink_kb(F.col("n"), m), "kb")) for m in ("framework", "bits_only", "synthetic")])


@query("w8_runtime")
def w8_runtime(spark, d):
    """Milliseconds that the collector takes from reports to estimates; collection is not counted."""
    g = _kept(supplier(spark, d))
    members, rows = cut(fifths(g)), []
    for eps in EPS:
        r = pipeline.collect(g, eps, allocation=0.7, prf=PRF)
        bits, bit_degrees = baselines.bits_only_reports(g, eps, PRF)
        made = baselines.synthetic_graph(g, eps, 4, prf=PRF)
        makes = {
            ("clustering", "framework"): lambda: pipeline.estimate_clustering(r),
            ("clustering", "bits_only"): lambda: clustering.estimate(bits, bit_degrees, r.n, eps, degree="d_bits"),
            ("clustering", "synthetic"): lambda: clustering.exact(made),
            ("modularity", "framework"): lambda: pipeline.estimate_modularity(r, members),
            ("modularity", "bits_only"): lambda: modularity.estimate(bits, bit_degrees, members, eps, "d_bits"),
            ("modularity", "synthetic"): lambda: modularity.exact(made, members),
        }
        rows += [(*names, eps, 1000 * measures.timed(make)) for names, make in makes.items()]
    return spark.createDataFrame(rows, "metric string, method string, eps double, ms double")


_W9 = (2.0, 6.0)
_W9_ALPHA = 0.7


def _w9_cc(eps: float) -> str:
    noise = s.laplace(s.uniform("dcc", "rank", "0"), 1 / eps)
    body = s.with_(_TRUTH, split_sql(eps, _W9_ALPHA))
    framework = f"SELECT 'clustering' AS task, 'framework' AS method, {eps}::DOUBLE AS eps, round(({body} {_mse_sql('', framework_cc(_W9_ALPHA * eps))}), 6) AS error"
    return framework + f" UNION ALL SELECT 'clustering', 'dedicated', {eps}::DOUBLE, round(({s.with_(_TRUTH)} SELECT avg(pow({noise}, 2)) FROM cc), 6)"


def _w9_mod(eps: float) -> str:
    q = s.modularity("obs_edges", "degrees", "d_star", s.debias("l", "n_c * (n_c - 1) / 2.0", _W9_ALPHA * eps))
    framework = s.with_(CUS, s.MEMBERS, s.reports(_W9_ALPHA * eps, (1 - _W9_ALPHA) * eps), q, _truth_sql())
    dedicated = s.with_(CUS, s.MEMBERS, dedicated_sql(eps), _truth_sql())
    error = "SELECT abs(a - b) / abs(a) FROM (SELECT sum(q_c) AS a FROM truth), (SELECT sum(q_c) AS b FROM q)"
    return " UNION ALL ".join(f"SELECT 'modularity' AS task, '{m}' AS method, {eps}::DOUBLE AS eps, round(({b} {error}), 6) AS error" for m, b in (("framework", framework), ("dedicated", dedicated)))


@query("w9_dedicated", " UNION ALL ".join(f(eps) for f in (_w9_cc, _w9_mod) for eps in _W9))
def w9_dedicated(spark, d):
    """The framework and mechanisms made for one metric: error of clustering, and of the modularity of planted communities."""
    g, h = _kept(supplier(spark, d)), _kept(customer(spark, d))
    truth, members, rows = cut(clustering.exact(g)), cut(planted(spark, d, h)), []
    exact = float(modularity.total(modularity.exact(h, members)).first()[0])
    for eps in _W9:
        cc = pipeline.estimate_clustering(pipeline.collect(g, eps, allocation=_W9_ALPHA, prf=PRF))
        q = pipeline.estimate_modularity(pipeline.collect(h, eps, "modularity", _W9_ALPHA, PRF), members)
        for method, estimate in (("framework", cc), ("dedicated", baselines.dedicated_clustering(g, eps, prf=PRF))):
            rows.append(_error(truth, estimate).select(F.lit("clustering").alias("task"), F.lit(method).alias("method"), F.lit(eps).alias("eps"), r6("mse", "error")))
        for method, estimate in (("framework", q), ("dedicated", baselines.dedicated_modularity(h, members, eps, prf=PRF))):
            rows.append(modularity.total(estimate).select(F.lit("modularity").alias("task"), F.lit(method).alias("method"), F.lit(eps).alias("eps"), r6(measures.relative_error(F.lit(exact), F.col("q")), "error")))
    return _union(rows)


@query("w10_variance", s.with_(SUP, "known AS (SELECT count(*)::DOUBLE AS n, avg(d) AS d FROM deg), ") + f"SELECT round({s.variance('n', 'd', 8.0)}, 6) AS variance, round({s.variance('n', 'd', 8.0, 'conditional')}, 6) AS conditional FROM known")
def w10_variance(spark, d):
    """Variance of the degree from bits at the mean degree of the suppliers."""
    known = supplier(spark, d).degrees().agg(F.count(F.lit(1)).cast("double").alias("n"), F.avg("d").alias("d"))
    return known.select(r6(f.bit_variance(F.col("n"), F.col("d"), 8.0), "variance"), r6(f.bit_variance(F.col("n"), F.col("d"), 8.0, "conditional"), "conditional"))


_ONES = f"sum(CASE WHEN x < {s.flip('k')} THEN 1 - truth ELSE truth END)"


@query("w11_edges", s.with_(SUP, s.pairs()) + f"SELECT k::DOUBLE AS eps, sum(truth)::BIGINT AS l_true, round(({_ONES} - {s.flip('k')} * count(*)) / (2 * {s.keep('k')} - 1), 6) AS l_est FROM all_pairs, range(1, 9) t(k) GROUP BY k")
def w11_edges(spark, d):
    eps = F.explode(F.array(*[F.lit(float(e)) for e in range(1, 9)])).alias("eps")
    rows = perturb.true_bits(supplier(spark, d), PRF).select("truth", "x", eps)
    sums = rows.groupBy("eps").agg(F.sum("truth").alias("l_true"), F.sum(f.response(F.col("truth"), F.col("x"), F.col("eps"))).alias("ones"), F.count(F.lit(1)).alias("pairs"))
    return sums.select("eps", "l_true", r6(f.debias(F.col("ones"), F.col("pairs"), F.col("eps")), "l_est"))


@query("w12_gate", s.with_(CUS) + "SELECT k::DOUBLE AS eps, count(*) FILTER (1 + floor(abs(c_acctbal))::BIGINT % 8 >= k) AS participants FROM customer, range(1, 9) t(k) GROUP BY 1")
def w12_gate(spark, d):
    eps = F.explode(F.array(*[F.lit(float(e)) for e in range(1, 9)])).alias("eps")
    return limits(spark, d).select("eps_u", eps).groupBy("eps").agg(F.count_if(F.col("eps_u") >= F.col("eps")).alias("participants"))


@query("w13_metrics")
def w13_metrics(spark, d):
    """Six metrics from reports beside their exact values; ``partner`` is the other node of a pair, else 0.

    Clustering, modularity and degree come from the compiled specs.
    """
    g, edges, degrees = refined(spark, d)
    edges, degrees = cut(edges), cut(degrees)
    members, true = fifths(g), g.degrees().withColumn("d_star", F.col("d").cast("double"))
    found = {
        "clustering": (spec.evaluate(spec.CLUSTERING, edges, degrees, g.n(), E1), clustering.exact(g).select(F.col("rank").alias("key"), F.col("cc").alias("value"))),
        "modularity": (spec.evaluate(spec.MODULARITY, edges, degrees, g.n(), E1, members), modularity.exact(g, members).select(F.col("community").alias("key"), F.col("q_c").alias("value"))),
        "degree": (spec.evaluate(spec.DEGREE, edges, degrees, g.n(), E1), true.select(F.col("rank").alias("key"), F.col("d").cast("double").alias("value"))),
        "eigenvector": tuple(centrality.eigenvector(g.nodes, e, 3, eps).select(F.col("rank").alias("key"), F.col("centrality").alias("value")) for e, eps in ((edges, E1), (g.edges, None))),
    }
    out = [a.join(b.withColumnRenamed("value", "exact"), "key").select(F.lit(m).alias("metric"), "key", F.lit(0).cast("long").alias("partner"), F.col("value").alias("estimate"), "exact") for m, (a, b) in found.items()]
    exact = similarity.structural(g.edges, None, g.degrees()).select("u", "v", F.col("score").alias("exact"))
    near = similarity.private(edges, None, degrees, g.n(), E1).join(exact, ["u", "v"], "left")
    pairs = near.select(F.explode(F.array(F.lit("structural"), F.lit("cosine"))).alias("metric"), F.col("u").alias("key"), F.col("v").alias("partner"), F.col("score").alias("estimate"), F.coalesce("exact", F.lit(0.0)).alias("exact"))  # on 0/1 rows the two measures are one
    return _union([*out, pairs])


@query("w14_cases", s.with_(SUP, s.triangles("edges", "tri")) + "SELECT t, d, n, round(t * pow(p, 3) + (d * (d - 1) / 2.0 - t) * p * p * q, 6) AS both, round(d * (n - d - 1.0) * p * q * 0.5, 6) AS one, round((n - d - 1.0) * (n - d - 2.0) / 2.0 * q * q * 0.5, 6) AS none FROM (SELECT t::DOUBLE AS t, d::DOUBLE AS d, n::DOUBLE AS n, " + f"{s.keep(E1)} AS p, {s.flip(E1)} AS q FROM (SELECT DISTINCT coalesce(t, 0) AS t, d, n FROM deg LEFT JOIN tri USING (rank) CROSS JOIN size))")
def w14_cases(spark, d):
    """The three cases at each pair of triangles and degree that a supplier has, in an observed graph of density 0.5."""
    g = supplier(spark, d)
    rows = clustering.exact(g).select("t", "d").distinct().crossJoin(F.broadcast(g.nodes.agg(F.count(F.lit(1)).alias("n")))).select(*[F.col(c).cast("double").alias(c) for c in ("t", "d", "n")])
    both, one, none = f.triangle_cases(F.col("t"), F.col("d"), F.col("n"), E1, 0.5)
    return rows.select("t", "d", "n", r6(both, "both"), r6(one, "one"), r6(none, "none"))


@query("w15_pilot", s.with_(CUS, f"pilot AS (SELECT d, d + {s.laplace(s.uniform('pilot', 'rank', '0'), 2 / 0.4)} AS x FROM deg), ") + "SELECT round(avg(d), 6) AS d_true, round(avg(x), 6) AS d_pilot, round(sum(d) / 2.0, 6) AS l_true, round(sum(x) / 2.0, 6) AS l_pilot FROM pilot")
def w15_pilot(spark, d):
    g = customer(spark, d)
    truth = g.degrees().agg(r6(F.avg("d"), "d_true"), r6(F.sum("d") / 2.0, "l_true"))
    return truth.crossJoin(budget.pilot(g, 4.0, 0.1, PRF).select(r6("d_mean", "d_pilot"), r6("edges", "l_pilot"))).select("d_true", "d_pilot", "l_true", "l_pilot")


@query("w16_variance_kind", " UNION ALL ".join(f"SELECT '{k}' AS kind, mse FROM ({s.with_(SUP, s.reports(E1, 1.0, kind=k))} SELECT round(avg(pow(d_star - d, 2)), 6) AS mse FROM degrees JOIN deg USING (rank))" for k in ("printed", "conditional")))
def w16_variance_kind(spark, d):
    rows = []
    for kind in ("printed", "conditional"):
        g, _, degrees = refined(spark, d, kind)
        rows.append(degrees.join(g.degrees(), "rank").agg(F.lit(kind).alias("kind"), r6(F.avg((F.col("d_star") - F.col("d")) * (F.col("d_star") - F.col("d"))), "mse")))
    return _union(rows)


@query("w17_calibration_kind")
def w17_calibration_kind(spark, d):
    g, edges, degrees = refined(spark, d)
    edges, degrees, truth = cut(edges), cut(degrees), cut(clustering.exact(g))
    return _union([_error(truth, clustering.estimate(edges, degrees, g.n(), E1, kind, kernel="wedges")).select(F.lit(kind).alias("calibration"), r6("mse")) for kind in ("mean_field", "moment")])
