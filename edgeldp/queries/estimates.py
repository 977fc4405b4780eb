"""Queries: clustering, modularity, communities, other metrics, baselines, measures."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from ..functions import formulas as f
from ..graph import clustered
from ..operators import baselines, centrality, clustering, collector, community, measures, modularity, similarity, triangles
from ..plans import allocate
from ..session import cut, written
from ..sources import builders
from . import sql as s
from .base import E1, E2, PRF, customer, fifths, kept, planted, query, r6, supplier
from .collection import CUS, REP, SUP, observed_edges, refined

_CC = "cc AS (SELECT rank, d, coalesce(t, 0) AS t, CASE WHEN d < 2 THEN 0.0 ELSE 2.0 * coalesce(t, 0) / (d * (d - 1)) END AS cc FROM deg LEFT JOIN tri USING (rank)), "
_SUPCC = SUP + s.triangles("edges", "tri") + _CC


@query("triangles_exact", s.with_(CUS, s.triangles("edges", "tri")) + "SELECT rank, t FROM tri")
def triangles_exact(spark, d):
    return triangles.in_clustered(customer(spark, d))


@query("cc_exact", s.with_(CUS, s.triangles("edges", "tri"), _CC) + "SELECT rank, d, t, round(cc, 6) AS cc FROM cc")
def cc_exact(spark, d):
    return clustering.exact(customer(spark, d)).select("rank", "d", "t", r6("cc"))


@query("cc_average", s.with_(CUS, s.triangles("edges", "tri"), _CC) + "SELECT count(*) AS nodes, round(avg(cc), 6) AS average, round(sum(t) / sum(d * (d - 1) / 2.0), 6) AS transitivity FROM cc")
def cc_average(spark, d):
    return clustering.average(clustering.exact(customer(spark, d))).select("nodes", r6("average"), r6("transitivity"))


_OBS = SUP + REP + s.triangles("obs_edges", "otri")


@query("triangles_observed", s.with_(_OBS) + "SELECT rank, t FROM otri")
def triangles_observed(spark, d):
    return triangles.by_wedges(observed_edges(spark, d)[1])


@query("cc_mean_field", s.with_(_OBS, f"cal AS (SELECT rank, coalesce(t, 0) AS t_obs, d_star, {s.mean_field('coalesce(t, 0)', 'd_star', 'n', E1, s.density('degrees', 'd_star', E1))} AS t_cal FROM degrees LEFT JOIN otri USING (rank) CROSS JOIN size), ") + f"SELECT rank, t_obs, round(t_cal, 6) AS t_cal, round({s.ratio('t_cal', 'd_star')}, 6) AS cc FROM cal")
def cc_mean_field(spark, d):
    g, edges, degrees = refined(spark, d)
    return clustering.estimate(edges, degrees, g.n(), E1).select("rank", "t_obs", r6("t_cal"), r6("cc"))


def _moment(eps) -> str:
    q = s.flip(eps)
    two, one = "(ones * (ones - 1.0) / 2.0 + wedge)", "((n - 2.0) * ones + e - ones)"
    return f"((coalesce(t, 0) - {q} * {two} + {q} * {q} * {one} - {q} * {q} * {q} * ((n - 1.0) * (n - 2.0) / 2.0)) / pow(2 * {s.keep(eps)} - 1, 3))"


_WEDGE = "wedges AS (SELECT o.rank, o.ones, coalesce((SELECT sum(p.ones - 1) FROM obs_arcs JOIN obs p ON p.rank = b WHERE a = o.rank), 0) AS wedge FROM obs o), "


@query("cc_moment", s.with_(_OBS, _WEDGE, f"cal AS (SELECT w.rank, coalesce(t, 0) AS t_obs, d_star, {_moment(E1)} AS t_cal FROM (SELECT wedges.*, d_star, n, (SELECT count(*) FROM obs_edges) AS e FROM wedges JOIN degrees USING (rank) CROSS JOIN size) w LEFT JOIN otri USING (rank)), ") + f"SELECT rank, t_obs, round(t_cal, 6) AS t_cal, round({s.ratio('t_cal', 'd_star')}, 6) AS cc FROM cal")
def cc_moment(spark, d):
    g, edges, degrees = refined(spark, d)
    return clustering.estimate(edges, degrees, g.n(), E1, "moment").select("rank", "t_obs", r6("t_cal"), r6("cc"))


_G = f"((SELECT count(*) FROM edges) / (n * (n - 1) / 2.0) * {s.keep(E1)} + (1 - (SELECT count(*) FROM edges) / (n * (n - 1) / 2.0)) * {s.flip(E1)})"


@query("cc_cases", s.with_(_SUPCC) + f"SELECT rank, round(t * pow(p, 3) + (d * (d - 1) / 2.0 - t) * p * p * q, 6) AS both, round(d * (n - d - 1.0) * p * q * g, 6) AS one, round((n - d - 1.0) * (n - d - 2.0) / 2.0 * q * q * g, 6) AS none FROM (SELECT cc.*, n, {s.keep(E1)} AS p, {s.flip(E1)} AS q, {_G} AS g FROM cc, size)")
def cc_cases(spark, d):
    g = supplier(spark, d)
    n = g.n()
    one = collector.density(g.edges, n).select(f.observed_density(F.col("density"), E1).alias("g"))
    rows = clustering.exact(g).crossJoin(F.broadcast(one))
    both, single, none = f.triangle_cases(F.col("t"), F.col("d"), n, E1, F.col("g"))
    return rows.select("rank", r6(both, "both"), r6(single, "one"), r6(none, "none"))


_EPS = range(1, 9)


@query("cc_loss_curve", s.with_(SUP, "known AS (SELECT avg(d) AS d FROM deg), ") + f"SELECT e::DOUBLE AS eps, a / 100.0 AS alpha, round({s.clustering_loss('(a / 100.0)', 'e', 'd')}, 6) AS loss FROM range(1, 9) x(e), range(5, 96) t(a), known")
def cc_loss_curve(spark, d):
    """The loss at the mean degree of the suppliers."""
    eps = F.explode(F.array(*[F.lit(float(e)) for e in _EPS])).alias("eps")
    known = supplier(spark, d).degrees().agg(F.avg("d").alias("d"))
    curve = spark.range(5, 96).select((F.col("id") / 100.0).alias("alpha"), eps).crossJoin(F.broadcast(known))
    return curve.select("eps", "alpha", r6(f.clustering_loss(F.col("alpha"), F.col("eps"), F.col("d")), "loss"))


def _best(loss: str) -> str:
    return f"SELECT e::DOUBLE AS eps, a / 1000.0 AS alpha FROM (SELECT e, a, row_number() OVER (PARTITION BY e ORDER BY {loss}, a) AS place FROM range(1, 9) x(e), range(1, 1000) t(a), known) WHERE place = 1"


@query("alpha_cc", s.with_(SUP, "known AS (SELECT avg(d) AS d FROM deg), ") + _best(s.clustering_loss("(a / 1000.0)", "e", "d")))
def alpha_cc(spark, d):
    mean = supplier(spark, d).degrees().agg(F.avg("d")).first()[0]
    return spark.createDataFrame([(float(e), allocate.clustering(mean, float(e))) for e in _EPS], "eps double, alpha double")


@query("alpha_mod", s.with_(SUP, "known AS (SELECT n::DOUBLE AS n, (SELECT count(*) FROM edges)::DOUBLE AS m FROM size), ") + _best(s.modularity_loss("(a / 1000.0)", "e", "n", "m")))
def alpha_mod(spark, d):
    g = supplier(spark, d)
    n, m = g.n(), g.edges.count()
    return spark.createDataFrame([(float(e), allocate.modularity(n, m, float(e))) for e in _EPS], "eps double, alpha double")


@query("mod_loss_curve", s.with_(SUP, "known AS (SELECT n::DOUBLE AS n, (SELECT count(*) FROM edges)::DOUBLE AS m FROM size), ") + f"SELECT e::DOUBLE AS eps, a / 100.0 AS alpha, round({s.modularity_loss('(a / 100.0)', 'e', 'n', 'm')} * m, 6) AS loss FROM range(1, 9) x(e), range(5, 96) t(a), known")
def mod_loss_curve(spark, d):
    """The loss at the size of the suppliers' graph, times its edges."""
    eps = F.explode(F.array(*[F.lit(float(e)) for e in _EPS])).alias("eps")
    known = supplier(spark, d).degrees().agg(F.count(F.lit(1)).cast("double").alias("n"), (F.sum("d") / 2.0).alias("m"))
    curve = spark.range(5, 96).select((F.col("id") / 100.0).alias("alpha"), eps).crossJoin(F.broadcast(known))
    return curve.select("eps", "alpha", r6(f.modularity_loss(F.col("alpha"), F.col("eps"), F.col("n"), F.col("m")) * F.col("m"), "loss"))


_EXACT = s.modularity("edges", "deg", "d", "l::DOUBLE")
_QROW = "SELECT community, n_c, round(l_c, 6) AS l_c, round(k_c, 6)::DOUBLE AS k_c, round(q_c, 6) AS q_c FROM q"


def _rounded(q):
    return q.select("community", "n_c", r6("l_c"), r6("k_c"), r6("q_c"))


@query("mod_exact", s.with_(CUS, s.MEMBERS, _EXACT) + _QROW)
def mod_exact(spark, d):
    g = customer(spark, d)
    return _rounded(modularity.exact(g, planted(spark, d, g)))


@query("mod_total", s.with_(CUS, s.MEMBERS, _EXACT) + "SELECT round(sum(q_c), 6) AS q FROM q")
def mod_total(spark, d):
    g = customer(spark, d)
    return modularity.total(modularity.exact(g, planted(spark, d, g))).select(r6("q"))


_PRIVATE = s.modularity("obs_edges", "degrees", "d_star", s.debias("l", "n_c * (n_c - 1) / 2.0", E1))


def customer_reports(spark, d, eps1=E1, eps2=E2):
    from ..operators import perturb

    g = customer(spark, d)
    g = clustered(cut(g.nodes), cut(g.cliques), cut(g.cross))  # else each step plans the tables anew
    edges = written(perturb.observed_edges(g, eps1, PRF))
    noisy = perturb.degree_noise(g.degrees(), eps2, PRF)
    return g, edges, cut(collector.refined_degrees(collector.observed(g.nodes, edges), noisy, g.n(), eps1, eps2))


@query("mod_private", s.with_(CUS, REP, s.MEMBERS, _PRIVATE) + _QROW)
def mod_private(spark, d):
    g, edges, degrees = customer_reports(spark, d)
    return _rounded(modularity.estimate(edges, degrees, planted(spark, d, g), E1))


def random_sets(nodes, sets: int, share: float, tag: str):
    """rank and community of ``sets`` overlapping random communities: the nodes of least hash in each."""
    from pyspark.sql import Window

    rows = nodes.select("rank", F.explode(F.sequence(F.lit(1), F.lit(sets))).alias("community")).withColumn("x", PRF.uniform(tag, "community", "rank"))
    place = F.row_number().over(Window.partitionBy("community").orderBy("x", "rank"))
    size = F.count(F.lit(1)).over(Window.partitionBy("community"))
    return rows.withColumn("place", place).withColumn("size", size).where(F.col("place") <= F.ceil(F.col("size") * share)).select("rank", F.col("community").cast("long").alias("community"))


def sets_sql(sets: int, share: float, tag: str) -> str:
    return f"members AS (SELECT rank, community FROM (SELECT rank, c AS community, n, row_number() OVER (PARTITION BY c ORDER BY {s.uniform(tag, 'c', 'rank')}, rank) AS place FROM nodes, range(1, {sets + 1}) t(c), size) WHERE place <= ceil(n * {share})), "


@query("mod_random_sets", s.with_(SUP, REP, sets_sql(40, 0.2, "set"), _PRIVATE) + _QROW)
def mod_random_sets(spark, d):
    g, edges, degrees = refined(spark, d)
    return _rounded(modularity.estimate(edges, degrees, random_sets(g.nodes, 40, 0.2, "set"), E1))


@query("mod_variance", s.with_(SUP, s.SUPPLIER_MEMBERS) + f"SELECT community, round(c * (c - 1) / 2.0 * (1.0 / (16 * pow({s.keep(E1)} - 0.5, 2)) - pow((SELECT count(*) FROM edges) / (n * (n - 1) / 2.0) - 0.5, 2)), 6) AS variance FROM (SELECT community, count(*) AS c FROM members GROUP BY 1), size")
def mod_variance(spark, d):
    g = supplier(spark, d)
    one = collector.density(g.edges, g.n())
    sizes = fifths(g).groupBy("community").agg(F.count(F.lit(1)).alias("c")).crossJoin(F.broadcast(one))
    return sizes.select("community", r6(f.edge_count_variance(F.col("c") * (F.col("c") - 1) / 2, F.col("density"), E1), "variance"))


_Q, _SPAN = s.flip(E1), f"(2 * {s.keep(E1)} - 1)"
_GAINS = f"gains AS (SELECT a, b, (1 - {_Q}) / {_SPAN} / m - x.d_star * y.d_star / (2.0 * m * m) AS gain FROM obs_arcs JOIN degrees x ON x.rank = a JOIN degrees y ON y.rank = b, (SELECT sum(d_star) / 2.0 AS m FROM degrees)), "


@query("louvain_first_gain", s.with_(SUP, REP, _GAINS) + "SELECT a, b, round(gain, 6) AS gain FROM gains")
def louvain_first_gain(spark, d):
    _, edges, degrees = refined(spark, d)
    return community.first_gains(edges, degrees, "d_star", E1).select("a", "b", r6("gain"))


@query("louvain_first_move", s.with_(SUP, REP, _GAINS) + "SELECT a, b, round(gain, 6) AS gain FROM (SELECT a, b, gain, row_number() OVER (PARTITION BY a ORDER BY round(gain, 12) DESC, b) AS place FROM gains WHERE gain > 0) WHERE place = 1")
def louvain_first_move(spark, d):
    _, edges, degrees = refined(spark, d)
    return community.best_moves(community.first_gains(edges, degrees, "d_star", E1)).select("a", "b", r6("gain"))


_CONTRACT = "sums AS (SELECT least(p.community, r.community) AS cu, greatest(p.community, r.community) AS cv, count(*) AS ones FROM edges JOIN members p ON p.rank = u JOIN members r ON r.rank = v GROUP BY 1, 2), sizes AS (SELECT community, count(*) AS c FROM members GROUP BY 1), "


@query("contract_planted", s.with_(CUS, s.MEMBERS, _CONTRACT) + "SELECT cu, cv, ones, CASE WHEN cu = cv THEN (x.c * (x.c - 1) / 2)::BIGINT ELSE x.c * y.c END AS pairs FROM sums JOIN sizes x ON x.community = cu JOIN sizes y ON y.community = cv")
def contract_planted(spark, d):
    g = customer(spark, d)
    return community.contract(g.cross, planted(spark, d, g), g.cliques)


@query("community_top3", s.with_(CUS, s.MEMBERS) + "SELECT place::INTEGER AS place, community, size FROM (SELECT community, size, row_number() OVER (ORDER BY size DESC, community) AS place FROM (SELECT community, count(*) AS size FROM members GROUP BY 1)) WHERE place <= 3")
def community_top3(spark, d):
    g = customer(spark, d)
    return community.sizes(planted(spark, d, g), 3)


@query("louvain_true")
def louvain_true(spark, d):
    g = customer(spark, d)
    return community.detect(g.nodes, g.edges, g.degrees(), "d")


@query("louvain_private")
def louvain_private(spark, d):
    g, edges, degrees = customer_reports(spark, d, 6.0, 2.0)
    return community.detect(g.nodes, edges, degrees, "d_star", 6.0)


@query("louvain_parallel")
def louvain_parallel(spark, d):
    g = supplier(spark, d)
    return community.detect(g.nodes, g.edges, g.degrees(), "d", kernel="parallel")


@query("label_propagation")
def label_propagation(spark, d):
    g = supplier(spark, d)
    return community.detect(g.nodes, g.edges, g.degrees(), "d", kernel="propagation")


@query("degree_centrality", s.with_(SUP) + "SELECT rank, d::DOUBLE AS centrality FROM deg")
def degree_centrality(spark, d):
    return centrality.degree(supplier(spark, d).degrees())


def _eigen(arcs: str, eps=None, k: int = 3) -> str:
    parts, last = [], "(SELECT rank, 1.0::DOUBLE AS x FROM nodes)"
    for i in range(k):
        y = "coalesce(y, 0)"
        if eps is not None:
            y = f"(({y} - {s.flip(eps)} * (s - x)) / (2 * {s.keep(eps)} - 1))"
        parts.append(f"w{i} AS (SELECT v.rank, {y} AS y FROM (SELECT rank, x, sum(x) OVER () AS s FROM {last}) v LEFT JOIN (SELECT a AS rank, sum(x) AS y FROM {arcs} JOIN {last} z ON z.rank = b GROUP BY 1) t USING (rank)), v{i} AS (SELECT rank, CASE WHEN m > 0 THEN y / m ELSE 0 END AS x FROM (SELECT rank, y, max(abs(y)) OVER () AS m FROM w{i})), ")
        last = f"v{i}"
    return "".join(parts)


@query("eigen_exact", s.with_(SUP, _eigen("arcs")) + "SELECT rank, round(x, 6) AS centrality FROM v2")
def eigen_exact(spark, d):
    g = supplier(spark, d)
    return centrality.eigenvector(g.nodes, g.edges, 3).select("rank", r6("centrality"))


@query("eigen_private", s.with_(SUP, REP, _eigen("obs_arcs", E1)) + "SELECT rank, round(x, 6) AS centrality FROM v2")
def eigen_private(spark, d):
    g, edges = observed_edges(spark, d)
    return centrality.eigenvector(g.nodes, edges, 3, E1).select("rank", r6("centrality"))


_ASKED = "asked AS (SELECT i.rank AS u, j.rank AS v FROM nodes i JOIN nodes j ON i.rank < j.rank WHERE i.rank <= 10), "


def asked(g):
    """Pairs of the first ten nodes with all later ones."""
    few = g.nodes.where("rank <= 10").select(F.col("rank").alias("u"))
    return few.join(F.broadcast(g.nodes.agg(F.max("rank").alias("n")))).withColumn("v", F.explode(F.sequence(F.col("u") + 1, F.col("n")))).select("u", "v")


def _common(arcs: str) -> str:
    return _ASKED + f"shared AS (SELECT u, v, (SELECT count(*) FROM {arcs} x JOIN {arcs} y ON x.b = y.b WHERE x.a = u AND y.a = v) AS c FROM asked), "


_SCORE = "scores AS (SELECT u, v, c::DOUBLE AS common, CASE WHEN x.d * y.d > 0 THEN c / sqrt(x.d * y.d) ELSE 0.0 END AS score FROM shared JOIN deg x ON x.rank = u JOIN deg y ON y.rank = v), "


@query("struct_sim_exact", s.with_(SUP, _common("arcs"), _SCORE) + "SELECT u, v, common, round(score, 6) AS score FROM scores")
def struct_sim_exact(spark, d):
    g = supplier(spark, d)
    return similarity.structural(g.edges, asked(g), g.degrees()).select("u", "v", "common", r6("score"))


@query("struct_sim_private", s.with_(SUP, REP, _common("obs_arcs"), f"est AS (SELECT u, v, (c - {_Q} * (x.ones + y.ones - 2 * (SELECT count(*) FROM obs_edges o WHERE o.u = shared.u AND o.v = shared.v)) + (n - 2) * {_Q} * {_Q}) / pow({_SPAN}, 2) AS common, greatest(x.d_star, 1.0) AS dx, greatest(y.d_star, 1.0) AS dy FROM shared JOIN degrees x ON x.rank = u JOIN degrees y ON y.rank = v CROSS JOIN size), ") + "SELECT u, v, round(common, 6) AS common, round(common / sqrt(dx * dy), 6) AS score FROM est")
def struct_sim_private(spark, d):
    g, edges, degrees = refined(spark, d)
    return similarity.private(edges, asked(g), degrees, g.n(), E1).select("u", "v", r6("common"), r6("score"))


@query("cosine_sim", s.with_(SUP, _ASKED) + "SELECT u, v, round(CASE WHEN x.n * y.n > 0 THEN c / (sqrt(x.n) * sqrt(y.n)) ELSE 0.0 END, 6) AS cosine FROM (SELECT u, v, (SELECT count(*) FROM arcs p JOIN arcs q ON p.b = q.b WHERE p.a = u AND q.a = v) AS c FROM asked) JOIN (SELECT rank, d AS n FROM deg) x ON x.rank = u JOIN (SELECT rank, d AS n FROM deg) y ON y.rank = v")
def cosine_sim(spark, d):
    g = supplier(spark, d)
    return similarity.structural(g.edges, asked(g), g.degrees()).select("u", "v", r6("score", "cosine"))


@query("walks_k3", s.with_(SUP) + "SELECT z.b AS rank, count(*) AS walks FROM arcs x JOIN arcs y ON y.a = x.b JOIN arcs z ON z.a = y.b WHERE x.a = 1 GROUP BY 1")
def walks_k3(spark, d):
    g = supplier(spark, d)
    return centrality.walks(g.nodes, g.edges, 3, 1)


@query("similar_top_k", s.with_(SUP, _common("arcs"), _SCORE) + "SELECT u, place::INTEGER AS place, v, round(score, 6) AS score FROM (SELECT u, v, score, row_number() OVER (PARTITION BY u ORDER BY score DESC, v) AS place FROM scores) WHERE place <= 5")
def similar_top_k(spark, d):
    g = supplier(spark, d)
    return similarity.top_k(similarity.structural(g.edges, asked(g), g.degrees()), 5).select("u", "place", "v", r6("score"))


@query("struct_sim_exact_all")
def struct_sim_exact_all(spark, d):
    """All pairs that share a neighbour; the score of any other is 0."""
    g = supplier(spark, d)
    return similarity.structural(g.edges, None, g.degrees()).select("u", "v", "common", r6("score"))


@query("struct_sim_private_all")
def struct_sim_private_all(spark, d):
    g, edges, degrees = refined(spark, d)
    return similarity.private(edges, None, degrees, g.n(), E1).select("u", "v", r6("common"), r6("score"))


@query("cosine_sim_all")
def cosine_sim_all(spark, d):
    """All pairs that share a neighbour; the cosine of any other is 0."""
    g = supplier(spark, d)
    return similarity.structural(g.edges, None, g.degrees()).select("u", "v", r6("score", "cosine"))


@query("similar_top_k_all")
def similar_top_k_all(spark, d):
    """The five most similar of all other nodes, for every node."""
    g = supplier(spark, d)
    return similarity.top_k_all(similarity.structural(g.edges, None, g.degrees()), g.nodes, 5).select("u", "place", "v", r6("score"))


@query("hubs_top_k", s.with_(SUP) + "SELECT rank, d::DOUBLE AS centrality FROM deg ORDER BY d DESC, rank LIMIT 10")
def hubs_top_k(spark, d):
    return centrality.top_k(centrality.degree(supplier(spark, d).degrees()), 10)


_EB = 4.0
_BITS = s.reports(_EB, E2) + s.triangles("obs_edges", "otri")


def bits_cc(eps, t="coalesce(t, 0)") -> str:
    return s.ratio(s.mean_field(t, "d_bits", "n", eps, s.density("degrees", "d_bits", eps)), "d_bits")


@query("bits_only_cc", s.with_(SUP, _BITS) + f"SELECT rank, round({bits_cc(_EB)}, 6) AS cc FROM degrees LEFT JOIN otri USING (rank) CROSS JOIN size")
def bits_only_cc(spark, d):
    return baselines.bits_only_clustering(kept(supplier(spark, d)), _EB, PRF).select("rank", r6("cc"))


@query("bits_only_mod", s.with_(SUP, _BITS, s.SUPPLIER_MEMBERS, s.modularity("obs_edges", "degrees", "d_bits", s.debias("l", "n_c * (n_c - 1) / 2.0", _EB))) + _QROW)
def bits_only_mod(spark, d):
    g = supplier(spark, d)
    return _rounded(baselines.bits_only_modularity(g, fifths(g), _EB, PRF))


@query("dedicated_cc", s.with_(_SUPCC) + f"SELECT rank, round(cc + {s.laplace(s.uniform('dcc', 'rank', '0'), 1 / _EB)}, 6) AS cc FROM cc")
def dedicated_cc(spark, d):
    return baselines.dedicated_clustering(supplier(spark, d), _EB, prf=PRF).select("rank", r6("cc"))


def dedicated_sql(eps) -> str:
    noise = lambda tag, other="0": s.laplace(s.uniform(tag, "m.rank", other), f"(2 / (0.5 * {eps}))")
    return (
        f"own AS (SELECT m.community, m.rank, (SELECT count(*) FROM arcs JOIN members r ON r.rank = b AND r.community = m.community WHERE a = m.rank) + {noise('dmi', 'm.community')} AS l, d + {noise('dmd')} AS k FROM members m JOIN deg USING (rank)), "
        f"whole AS (SELECT sum(d + {noise('dmd')}) / 2.0 AS m FROM deg m), "
        "q AS (SELECT community, n_c, l_c, k_c, l_c / m - pow(k_c / (2.0 * m), 2) AS q_c FROM (SELECT community, count(*) AS n_c, sum(l) / 2.0 AS l_c, sum(k) AS k_c FROM own GROUP BY 1), whole), "
    )


@query("dedicated_mod", s.with_(SUP, s.SUPPLIER_MEMBERS, dedicated_sql(_EB)) + _QROW)
def dedicated_mod(spark, d):
    g = supplier(spark, d)
    return _rounded(baselines.dedicated_modularity(g, fifths(g), _EB, prf=PRF))


def split_sql(eps: float, alpha: float) -> str:
    return s.reports(alpha * eps, (1 - alpha) * eps) + s.triangles("obs_edges", "otri")


def framework_cc(eps1) -> str:
    return s.ratio(s.mean_field("coalesce(t, 0)", "d_star", "n", eps1, s.density("degrees", "d_star", eps1)), "d_star")


@query("const_alpha_cc", s.with_(SUP, split_sql(4.0, 0.7)) + f"SELECT rank, round({framework_cc(0.7 * 4.0)}, 6) AS cc FROM degrees LEFT JOIN otri USING (rank) CROSS JOIN size")
def const_alpha_cc(spark, d):
    from ..plans import pipeline

    r = pipeline.collect(kept(supplier(spark, d)), 4.0, allocation=0.7, prf=PRF)
    return pipeline.estimate_clustering(r).select("rank", r6("cc"))


@query("synthetic_graph")
def synthetic_graph(spark, d):
    return baselines.synthetic_graph(supplier(spark, d), 4.0, 4, prf=PRF).edges


@query("synthetic_cc")
def synthetic_cc(spark, d):
    return clustering.exact(baselines.synthetic_graph(supplier(spark, d), 4.0, 4, prf=PRF)).select("rank", "cc")


@query("synthetic_mod")
def synthetic_mod(spark, d):
    g = supplier(spark, d)
    return modularity.exact(baselines.synthetic_graph(g, 4.0, 4, prf=PRF), fifths(g))


@query("mse_cc", s.with_(_SUPCC, REP, s.triangles("obs_edges", "otri"), f"est AS (SELECT rank, {framework_cc(E1)} AS cc FROM degrees LEFT JOIN otri USING (rank) CROSS JOIN size), ") + "SELECT round(avg(pow(cc.cc - est.cc, 2)), 6) AS mse FROM cc JOIN est USING (rank)")
def mse_cc(spark, d):
    g, edges, degrees = refined(spark, d)
    return measures.mse(clustering.exact(g), clustering.estimate(edges, degrees, g.n(), E1, kernel="wedges"), "rank").select(r6("mse"))


@query("re_mod", s.with_(CUS, REP, s.MEMBERS, _PRIVATE, "truth AS (SELECT sum(l / m - pow(k / (2.0 * m), 2)) AS q FROM (SELECT community, sum(d) AS k, (SELECT count(*) FROM edges JOIN members p ON p.rank = u JOIN members r ON r.rank = v WHERE p.community = x.community AND r.community = x.community) AS l, (SELECT count(*) FROM edges)::DOUBLE AS m FROM members x JOIN deg USING (rank) GROUP BY 1)), ") + "SELECT round(abs(truth.q - e.q) / abs(truth.q), 6) AS re FROM truth, (SELECT sum(q_c) AS q FROM q) e")
def re_mod(spark, d):
    g, edges, degrees = customer_reports(spark, d)
    members = planted(spark, d, g)
    truth = modularity.total(modularity.exact(g, members)).withColumnRenamed("q", "a")
    found = modularity.total(modularity.estimate(edges, degrees, members, E1))
    return truth.crossJoin(found).select(r6(measures.relative_error(F.col("a"), F.col("q")), "re"))


#: A second partition of the customers: by nation and parity of the key.
_OTHER = "other AS (SELECT rank, c_nationkey * 2 + c_custkey % 2 AS community FROM customer JOIN nodes ON node_id = c_custkey), cells AS (SELECT m.community AS x, o.community AS y, count(*) AS n FROM members m JOIN other o USING (rank) GROUP BY 1, 2), "


def other(spark, d, g):
    rows = builders.table(spark, d, "customer").select(F.col("c_custkey").alias("node_id"), (F.col("c_nationkey") * 2 + F.col("c_custkey") % 2).alias("community"))
    return rows.join(g.nodes, "node_id").select("rank", "community")


_NODES = "nodes AS (SELECT c_custkey AS node_id, row_number() OVER (ORDER BY c_custkey) AS rank FROM customer), "


def _customers(spark, d):
    from ..graph import LdpGraph, densify

    nodes = densify(builders.table(spark, d, "customer").select(F.col("c_custkey").alias("node_id")))
    return LdpGraph(nodes, nodes.select(F.col("rank").alias("u"), F.col("rank").alias("v")).where("false"))


@query("ari_planted", s.with_(_NODES, s.MEMBERS, _OTHER) + "SELECT round((s - sx * sy / t) / ((sx + sy) / 2.0 - sx * sy / t), 6) AS ari FROM (SELECT (SELECT sum(n * (n - 1) / 2.0) FROM cells) AS s, (SELECT sum(m * (m - 1) / 2.0) FROM (SELECT sum(n) AS m FROM cells GROUP BY x)) AS sx, (SELECT sum(m * (m - 1) / 2.0) FROM (SELECT sum(n) AS m FROM cells GROUP BY y)) AS sy, (SELECT sum(n) * (sum(n) - 1) / 2.0 FROM cells) AS t)")
def ari_planted(spark, d):
    g = _customers(spark, d)
    return measures.ari(planted(spark, d, g), other(spark, d, g)).select(r6("ari"))


@query(
    "ami_planted",
    s.with_(_NODES, s.MEMBERS, _OTHER, "p AS (SELECT x, sum(n)::BIGINT AS a FROM cells GROUP BY 1), r AS (SELECT y, sum(n)::BIGINT AS b FROM cells GROUP BY 1), tot AS (SELECT sum(n)::BIGINT AS t FROM cells), grid AS (SELECT a, b, ca * cb AS times, unnest(range(greatest(1, a + b - t), least(a, b) + 1)) AS o, t FROM (SELECT a, count(*) AS ca FROM p GROUP BY 1), (SELECT b, count(*) AS cb FROM r GROUP BY 1), tot), ")
    + "SELECT round((mi - emi) / (greatest(hx, hy) - emi), 6) AS ami FROM (SELECT (SELECT sum(n / t::DOUBLE * ln(n * t::DOUBLE / (a * b))) FROM cells JOIN p USING (x) JOIN r USING (y), tot) AS mi, (SELECT -sum(a / t::DOUBLE * ln(a / t::DOUBLE)) FROM p, tot) AS hx, (SELECT -sum(b / t::DOUBLE * ln(b / t::DOUBLE)) FROM r, tot) AS hy, (SELECT sum(times * o / t::DOUBLE * ln(o * t::DOUBLE / (a * b)) * exp(lgamma(a + 1) + lgamma(b + 1) + lgamma(t - a + 1) + lgamma(t - b + 1) - lgamma(t + 1) - lgamma(o + 1) - lgamma(a - o + 1) - lgamma(b - o + 1) - lgamma(t - a - b + o + 1))) FROM grid) AS emi)",
)
def ami_planted(spark, d):
    g = _customers(spark, d)
    return measures.ami(planted(spark, d, g), other(spark, d, g)).select(r6("ami"))


_UPLINK = "CASE method WHEN 'bits_only' THEN (n // 2) / 8.0 WHEN 'framework' THEN (n // 2) / 8.0 + 2 ELSE n * 6 / 8.0 END / 1000.0"


@query("uplink_cost", f"SELECT segment, n, method, round({_UPLINK}, 6)::DOUBLE AS kb FROM (SELECT c_mktsegment AS segment, count(*) AS n FROM customer GROUP BY 1), (VALUES ('framework'), ('bits_only'), ('synthetic')) v(method)")
def uplink_cost(spark, d):
    """Report of one customer, where each market segment is a graph of its own."""
    sizes = builders.table(spark, d, "customer").groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("n"))
    return reduce(lambda a, b: a.union(b), [sizes.select("segment", "n", F.lit(m).alias("method"), r6(measures.uplink_kb(F.col("n"), m), "kb")) for m in ("framework", "bits_only", "synthetic")])
