"""Queries: graphs, budgets, user side, collector side."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas as f
from ..operators import collector, perturb
from ..plans import budget
from ..session import cut, written
from ..sources import builders
from . import sql as s
from .base import E1, E2, ORACLES, PRF, QUERIES, customer, kept, query, r6, supplier

SHORT = {"graph_supplier": "supplier_clearance", "graph_customer": "customer_affinity", "graph_user": "user_cooccurrence", "graph_document": "document_overlap", "graph_part": "part_copurchase", "graph_embedding": "embedding_cosine", "graph_nation": "nation_trade"}
for _key, _name in SHORT.items():
    QUERIES[_key] = lambda spark, d, name=_name: builders.REGISTRY[name](spark, d).edges
    ORACLES[_key] = s.with_(s.graph(_name)) + "SELECT u, v FROM edges"

SUP = s.graph("supplier_clearance")
CUS = s.graph("customer_affinity")
REP = s.reports(E1, E2)


@query("page_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/:]+)', 1) AS host, count(*) AS pages, sum(len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)))::BIGINT AS links FROM pages GROUP BY 1")
def page_hosts(spark, d):
    return builders.page_hosts(spark, d)


@query("graph_degrees", s.with_(SUP) + "SELECT node_id, rank, d FROM nodes JOIN deg USING (rank)")
def graph_degrees(spark, d):
    g = supplier(spark, d)
    return g.nodes.join(g.degrees(), "rank").select("node_id", "rank", "d")


@query("graph_document_all")
def graph_document_all(spark, d):
    """Nodes of the document graph without a bound on how many share a line, with their degrees; 0 is isolated."""
    return builders.line_degrees(builders.table(spark, d, "documents").select("doc_id", "text"))


@query("graph_isolated", s.with_(s.graph("document_overlap")) + "SELECT node_id, rank FROM nodes WHERE rank NOT IN (SELECT a FROM arcs)")
def graph_isolated(spark, d):
    return builders.document_overlap(spark, d).isolated().select("node_id", "rank")


_SUMMARY = ("supplier_clearance", "user_cooccurrence", "document_overlap", "nation_trade")


@query("graph_summary", " UNION ALL ".join(f"SELECT * FROM ({s.with_(s.graph(n))} SELECT '{n}' AS graph, count(*) AS n, (SELECT count(*) FROM edges) AS edges, max(d) AS d_max, round(avg(d), 6) AS d_mean FROM deg)" for n in _SUMMARY))
def graph_summary(spark, d):
    rows = []
    for name in _SUMMARY:
        degrees = builders.REGISTRY[name](spark, d).degrees()
        rows.append(degrees.agg(F.lit(name).alias("graph"), F.count(F.lit(1)).alias("n"), (F.sum("d") / 2).cast("long").alias("edges"), F.max("d").alias("d_max"), r6(F.avg("d"), "d_mean")))
    return reduce(lambda a, b: a.unionByName(b), rows)


_PLAN = budget.split(4.0, 0.5)


@query("budget_compose", s.with_(SUP) + f"SELECT node_id AS principal, sum(e)::DECIMAL(28,9) AS eps_total FROM nodes, (VALUES ({_PLAN.pilot}::DECIMAL(18,9)), ({_PLAN.bits}::DECIMAL(18,9)), ({_PLAN.degree}::DECIMAL(18,9))) v(e) GROUP BY 1")
def budget_compose(spark, d):
    return budget.compose(budget.ledger(spark, supplier(spark, d).nodes, _PLAN))


_LIMIT = "1 + floor(abs(c_acctbal))::BIGINT % 8"


def limits(spark, d):
    """node_id and eps_u of the customers: 1 to 8 by their balance."""
    return builders.table(spark, d, "customer").select(F.col("c_custkey").alias("node_id"), (F.floor(F.abs("c_acctbal")) % 8 + 1).cast("double").alias("eps_u"))


@query("budget_gate", s.with_(CUS, f"ok AS (SELECT rank FROM nodes JOIN customer ON c_custkey = node_id WHERE {_LIMIT} >= 4), ") + "SELECT (SELECT count(*) FROM ok) AS participants, count(*) AS edges FROM edges WHERE u IN (SELECT rank FROM ok) AND v IN (SELECT rank FROM ok)")
def budget_gate(spark, d):
    sub = customer(spark, d).subgraph(budget.admit(limits(spark, d), _PLAN))
    return sub.nodes.agg(F.count(F.lit(1)).alias("participants")).crossJoin(sub.edge_count())


_PILOT = f"pilot AS (SELECT rank, d + {s.laplace(s.uniform('pilot', 'rank', '0'), 2 / 0.4)} AS d_noisy FROM deg), "


@query("pilot_stats", s.with_(SUP, _PILOT, "modes AS (SELECT round(d_noisy) AS r, count(*) AS c FROM pilot GROUP BY 1), ") + "SELECT round(avg(d_noisy), 6) AS d_mean, round(quantile_cont(d_noisy, 0.5), 6) AS d_median, (SELECT r FROM modes ORDER BY c DESC, r LIMIT 1) AS d_mode, round(sum(d_noisy) / 2.0, 6) AS edges FROM pilot")
def pilot_stats(spark, d):
    row = budget.pilot(supplier(spark, d), 4.0, 0.1, PRF)
    return row.select(r6("d_mean"), r6("d_median"), "d_mode", r6("edges"))


@query("edge_posterior", s.with_(SUP) + f"SELECT eps::DOUBLE AS eps, round(g * {s.keep('eps')} / (g * {s.keep('eps')} + (1 - g) * {s.flip('eps')}), 6) AS posterior FROM (SELECT (SELECT count(*) FROM edges) / (n * (n - 1) / 2.0) AS g FROM size), range(1, 9) t(eps)")
def edge_posterior(spark, d):
    g = supplier(spark, d)
    one = collector.density(g.edges, g.n())
    return spark.range(1, 9).select(F.col("id").cast("double").alias("eps")).crossJoin(F.broadcast(one)).select("eps", r6(f.edge_posterior(F.col("density"), F.col("eps")), "posterior"))


@query("protocol_cost", f"SELECT p AS protocol, e::DOUBLE AS eps, customers, (c * e * 0.5 + e * 0.5)::DOUBLE AS cost FROM (VALUES ('half', 1), ('full', 2), ('full_halved', 1)) v(p, c), (SELECT {_LIMIT} AS e, count(*) AS customers FROM customer GROUP BY 1)")
def protocol_cost(spark, d):
    """What is lost about one edge by protocol, at the customers' own limits, and how many have each."""
    own, half = limits(spark, d).groupBy(F.col("eps_u").alias("eps")).agg(F.count(F.lit(1)).alias("customers")), F.col("eps") * 0.5
    return reduce(DataFrame.union, [own.select(F.lit(p).alias("protocol"), "eps", "customers", budget.collector_cost(p, half, half).alias("cost")) for p in ("half", "full", "full_halved")])


@query("pair_owner", s.with_(SUP, s.pairs()) + "SELECT owner, partner FROM all_pairs")
def pair_owner(spark, d):
    g = supplier(spark, d)
    return perturb.owned_pairs(g.nodes, g.n()).select("owner", "partner")


@query("owner_load", s.with_(SUP, s.pairs()) + "SELECT owner, count(*) AS bits FROM all_pairs GROUP BY 1")
def owner_load(spark, d):
    g = supplier(spark, d)
    return perturb.owned_pairs(g.nodes, g.n()).groupBy("owner").agg(F.count(F.lit(1)).alias("bits"))


def _bit(u: str, eps) -> str:
    return f"(CASE WHEN {u} < {s.flip(eps)} THEN 1 - truth ELSE truth END)"


@query("response_half", s.with_(SUP, s.pairs()) + f"SELECT owner, partner, {_bit('x', E1)}::INTEGER AS bit FROM all_pairs")
def response_half(spark, d):
    return perturb.half_matrix(supplier(spark, d), E1, PRF)


_FULL = f"full_bits AS (SELECT u AS owner, v AS partner, {_bit('x', E1)} AS bit FROM all_pairs UNION ALL SELECT v, u, {_bit(s.uniform('bitR', 'u', 'v'), E1)} FROM all_pairs), "


@query("response_full", s.with_(SUP, s.pairs(), _FULL) + "SELECT owner, partner, bit::INTEGER AS bit FROM full_bits")
def response_full(spark, d):
    return perturb.full_matrix(supplier(spark, d), E1, PRF)


@query("response_full_merged", s.with_(SUP, s.pairs(), _FULL) + "SELECT how, sum(b)::DOUBLE AS total FROM (SELECT unnest(['mean', 'and', 'or', 'upper']) AS how, unnest([avg(bit), min(bit)::DOUBLE, max(bit)::DOUBLE, max(CASE WHEN owner < partner THEN bit END)::DOUBLE]) AS b FROM full_bits GROUP BY least(owner, partner), greatest(owner, partner)) GROUP BY 1")
def response_full_merged(spark, d):
    bits = perturb.full_matrix(supplier(spark, d), E1, PRF)
    return reduce(lambda a, b: a.union(b), [collector.merge_duplicate_bits(bits, how).agg(F.lit(how).alias("how"), F.sum("bit").alias("total")) for how in ("mean", "and", "or", "upper")])


@query("response_unary", s.with_(SUP, s.pairs()) + f"SELECT owner, partner, (CASE WHEN x < (CASE WHEN truth = 1 THEN 0.5 ELSE {s.flip(E1)} END) THEN 1 ELSE 0 END)::INTEGER AS bit FROM all_pairs")
def response_unary(spark, d):
    return perturb.half_matrix(supplier(spark, d), E1, PRF, mechanism="unary")


@query("unary_ablation", s.with_(SUP, s.pairs()) + " UNION ALL ".join(f"SELECT {e}::DOUBLE AS eps, '{m}' AS mechanism, sum(truth)::BIGINT AS l_true, round((sum(CASE WHEN x < (CASE WHEN truth = 1 THEN {p} ELSE {s.flip(e)} END) THEN {hit} ELSE {miss} END) - {s.flip(e)} * count(*)) / ({top} - {s.flip(e)}), 6) AS l_est FROM all_pairs" for e in (1.0, 2.0, 4.0) for m, p, top, hit, miss in (("response", s.flip(e), s.keep(e), "1 - truth", "truth"), ("unary", "0.5", "0.5", "1", "0"))))
def unary_ablation(spark, d):
    """Edges counted from bits of both mechanisms, each debiased by its own rates."""
    g = supplier(spark, d)
    n, truth, out = g.n(), g.edges.agg(F.count(F.lit(1)).alias("l_true")), []
    for e in (1.0, 2.0, 4.0):
        for mechanism, counted in (("response", collector.edge_count), ("unary", collector.edge_count_unary)):
            found = counted(perturb.ones(perturb.half_matrix(g, e, PRF, mechanism=mechanism)), n, e)
            out.append(found.crossJoin(truth).select(F.lit(e).alias("eps"), F.lit(mechanism).alias("mechanism"), "l_true", r6("l_est")))
    return reduce(DataFrame.union, out)


for _key, _sens in (("degree_noise_safe", 2), ("degree_noise_naive", 1)):
    QUERIES[_key] = lambda spark, d, k=_sens: perturb.degree_noise(supplier(spark, d).degrees(), E2, PRF, k).select("rank", r6("d_noisy"))
    ORACLES[_key] = s.with_(SUP) + f"SELECT rank, round(d + {s.laplace(s.uniform('deg', 'rank', '0'), _sens / E2)}, 6) AS d_noisy FROM deg"


def observed_edges(spark, d):
    g = kept(supplier(spark, d))
    return g, perturb.observed_edges(g, E1, PRF)


@query("mirror_bits", s.with_(SUP, REP) + "SELECT a, b FROM obs_arcs")
def mirror_bits(spark, d):
    return collector.mirror(observed_edges(spark, d)[1])


@query("observed_degree", s.with_(SUP, REP) + "SELECT rank, ones FROM obs")
def observed_degree(spark, d):
    g, edges = observed_edges(spark, d)
    return collector.observed(g.nodes, edges)


@query("observed_density", s.with_(SUP, REP) + "SELECT count(*) AS edges, round(count(*) / (n * (n - 1) / 2.0), 6) AS density FROM obs_edges, size GROUP BY n")
def observed_density(spark, d):
    g, edges = observed_edges(spark, d)
    return collector.density(edges, g.n()).select("edges", r6("density"))


@query("degree_bits_raw", s.with_(SUP, REP) + "SELECT rank, ones, ones::DOUBLE AS d_bits FROM obs")
def degree_bits_raw(spark, d):
    g = kept(supplier(spark, d))
    return collector.degrees_from_bits(perturb.node_ones(g, {"ones": (("bit", E1),)}, PRF), g.n(), E1, False)


@query("degree_bits_cal", s.with_(SUP, REP) + "SELECT rank, ones, round(d_bits, 6) AS d_bits FROM degrees")
def degree_bits_cal(spark, d):
    g, edges = observed_edges(spark, d)
    return collector.degrees_from_bits(collector.observed(g.nodes, edges), g.n(), E1).select("rank", "ones", r6("d_bits"))


@query("degree_variance", s.with_(SUP) + f"SELECT rank, round({s.variance('n', 'd', E1)}, 6) AS printed, round({s.variance('n', 'd', E1, 'conditional')}, 6) AS conditional FROM deg, size")
def degree_variance(spark, d):
    g = supplier(spark, d)
    n = g.n()
    return g.degrees().select("rank", r6(f.bit_variance(n, F.col("d"), E1), "printed"), r6(f.bit_variance(n, F.col("d"), E1, "conditional"), "conditional"))


def refined(spark, d, kind="printed", once=False):
    """Graph, observed edges and refined degrees; edges and degrees are written unless the degrees are used ``once`` and alone."""
    g, edges = observed_edges(spark, d)
    edges = edges if once else written(edges)
    noisy = perturb.degree_noise(g.degrees(), E2, PRF)
    degrees = collector.refined_degrees(collector.observed(g.nodes, edges), noisy, g.n(), E1, E2, kind)
    return g, edges, degrees if once else cut(degrees)


@query("degree_refined", s.with_(SUP, REP) + "SELECT rank, round(d_bits, 6) AS d_bits, round(d_noisy, 6) AS d_noisy, round(d_star, 6) AS d_star FROM degrees")
def degree_refined(spark, d):
    return refined(spark, d, once=True)[2].select("rank", r6("d_bits"), r6("d_noisy"), r6("d_star"))


@query("edge_count_est", s.with_(SUP, REP) + f"SELECT count(*) AS l_obs, round({s.debias('count(*)', 'n * (n - 1) / 2.0', E1)}, 6) AS l_est FROM obs_edges, size GROUP BY n")
def edge_count_est(spark, d):
    g, edges = observed_edges(spark, d)
    return collector.edge_count(edges, g.n(), E1).select("l_obs", r6("l_est"))


@query("bit_confusion", s.with_(SUP, REP) + "SELECT 'kept' AS kind, count(*) AS edges FROM (SELECT u, v FROM edges INTERSECT SELECT u, v FROM obs_edges) UNION ALL SELECT 'lost', count(*) FROM (SELECT u, v FROM edges EXCEPT SELECT u, v FROM obs_edges) UNION ALL SELECT 'false', count(*) FROM (SELECT u, v FROM obs_edges EXCEPT SELECT u, v FROM edges)")
def bit_confusion(spark, d):
    g, _ = observed_edges(spark, d)
    parts = (("kept", perturb.true_ones(g, E1, PRF)), ("lost", perturb.true_ones(g, E1, PRF, kept=False)), ("false", perturb.false_ones(g, E1, PRF)))
    return reduce(lambda a, b: a.union(b), [p.agg(F.lit(k).alias("kind"), F.count(F.lit(1)).alias("edges")) for k, p in parts])
