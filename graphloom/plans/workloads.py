"""Named queries over the given tables, each with its SQL text for the oracle engine where there is one."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.portable import feature_sql, mix, mix_sql, weight
from ..operators import messages as M
from ..operators import order as O
from ..operators import partition as P
from ..operators import schedule as S
from ..sources import graphs as G
from ..sources.graphs_sql import over
from .lineage import cut

QUERIES: dict = {}
SQL: dict[str, str] = {}
N = 4  # parts
D = 4  # width of integer features


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


# ---- pieces of SQL ------------------------------------------------------------------------------

RANDOM = f"parts AS (SELECT node_id, {mix_sql('node_id')} % {N} AS part_id FROM nodes)"
CHUNK = f"parts AS (SELECT node_id, ntile({N}) OVER (ORDER BY node_id) - 1 AS part_id FROM nodes)"
MODULO = f"parts AS (SELECT node_id, node_id % {N} AS part_id FROM nodes)"
ENDS = "ends AS (SELECT src, dst, a.part_id AS p_src, b.part_id AS p_dst FROM arcs JOIN parts a ON src = a.node_id JOIN parts b ON dst = b.node_id)"
RAND = f"{RANDOM}, {ENDS}"
FEATURES = "h AS (SELECT node_id, " + ", ".join(f"{feature_sql('node_id', i)} AS h{i}" for i in range(D)) + " FROM nodes)"
ASSIGN = {"random": RANDOM, "chunk": CHUNK, "mod": MODULO}
MAKE = {"random": lambda g: P.random_parts(g.nodes, N), "chunk": lambda g: P.chunk_parts(g.nodes, N), "mod": lambda g: P.modulo_parts(g.nodes, N)}


def _rand(spark, sf, graph=G.copart2):
    g = graph(spark, sf)
    return g, P.random_parts(g.nodes, N)


def _wide(df: DataFrame, d: int, c: str = "a", names: str = "v", digits: int | None = None) -> DataFrame:
    value = lambda i: F.element_at(c, i + 1) if digits is None else F.round(F.element_at(c, i + 1), digits)
    return df.select("node_id", *[value(i).alias(f"{names}{i}") for i in range(d)])


def _sum_sql(how: str = "SUM") -> str:
    """agg: neighbours' features by node."""
    cells = ", ".join({"SUM": f"coalesce(sum(h{i}), 0)::BIGINT AS v{i}", "MAX": f"coalesce(max(h{i}), 0)::BIGINT AS v{i}", "MEAN": f"round(coalesce(sum(h{i})::DOUBLE / count(h{i}), 0.0), 6) AS v{i}"}[how] for i in range(D))
    return f"SELECT nodes.node_id, {cells} FROM nodes LEFT JOIN arcs ON dst = nodes.node_id LEFT JOIN h ON h.node_id = src GROUP BY 1"


# ---- graphs -------------------------------------------------------------------------------------


def _stats(name):
    def run(spark, sf):
        d = G.DEGREES[name](spark, sf) if name in G.DEGREES else G.BUILDERS[name](spark, sf).degrees()
        return d.agg(F.count(F.lit(1)).alias("nodes"), F.sum("degree").alias("arcs"), F.min("degree").alias("min_degree"), F.max("degree").alias("max_degree"), F.round(F.sum("degree") / F.count(F.lit(1)), 6).alias("avg_degree"), F.count_if(F.col("degree") == 0).alias("isolated"))

    return run


for _g in G.BUILDERS:
    query(
        f"graph_stats_{_g}",
        over(
            _g,
            "SELECT count(*) AS nodes, sum(degree)::BIGINT AS arcs, min(degree) AS min_degree, max(degree) AS max_degree, round(sum(degree)::DOUBLE / count(*), 6) AS avg_degree, count_if(degree = 0)::BIGINT AS isolated FROM deg",
            "deg AS (SELECT node_id, count(dst) AS degree FROM nodes LEFT JOIN arcs ON dst = node_id GROUP BY 1)",
        ),
    )(_stats(_g))


@query("graph_stats_doctoken", "WITH t AS (SELECT DISTINCT doc_id, token FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[\\s.,;:!?]+')) AS token FROM documents) WHERE length(token) >= 3), d AS (SELECT token, count(*) AS n FROM t GROUP BY 1) SELECT count(*) AS tokens, sum(n)::BIGINT AS edges, max(n) AS max_degree FROM d")
def _(spark, sf):
    return G.doc_tokens(spark, sf).groupBy("token").agg(F.count(F.lit(1)).alias("n")).agg(F.count(F.lit(1)).alias("tokens"), F.sum("n").alias("edges"), F.max("n").alias("max_degree"))


@query("degree_hist", over("copart2", "SELECT degree, count(*) AS nodes FROM (SELECT dst, count(*) AS degree FROM arcs GROUP BY 1) GROUP BY 1"))
def _(spark, sf):
    return G.copart2(spark, sf).degrees().groupBy("degree").agg(F.count(F.lit(1)).alias("nodes"))


# ---- message passing ----------------------------------------------------------------------------


def _aggregate(how, digits=None):
    def run(spark, sf):
        g = G.copart2(spark, sf)
        return _wide(M.aggregate(g, M.integer_features(g.nodes, D), D, how), D, digits=digits)

    return run


for _how in ("sum", "max"):
    query(f"agg_{_how}", over("copart2", _sum_sql(_how.upper()), FEATURES))(_aggregate(_how))
query("agg_mean", over("copart2", _sum_sql("MEAN"), FEATURES))(_aggregate("mean", 6))
query(
    "agg_symnorm",
    over(
        "copart2",
        "SELECT dst AS node_id, " + ", ".join(f"round(sum(h{i} / sqrt((a.degree + 1.0) * (b.degree + 1.0))), 4) AS v{i}" for i in range(D)) + " FROM looped JOIN h ON h.node_id = src JOIN deg a ON a.node_id = src JOIN deg b ON b.node_id = dst GROUP BY 1",
        FEATURES + ", deg AS (SELECT node_id, count(dst) AS degree FROM nodes LEFT JOIN arcs ON dst = node_id GROUP BY 1), looped AS (SELECT src, dst FROM arcs UNION ALL SELECT node_id, node_id FROM nodes)",
    ),
)(_aggregate("symnorm", 4))

_LEFT, _RIGHT = [[0.1, -0.2, 0.05, 0.1], [-0.05, 0.1, 0.2, -0.1]], [[0.2, 0.1, -0.1, 0.05], [0.1, 0.05, -0.2, 0.15]]
_dot = lambda v, t: "(" + " + ".join(f"{t}.h{i} * {x}::DOUBLE" for i, x in enumerate(v)) + ")"
_raw = lambda k: f"({_dot(_LEFT[k], 'b')} + {_dot(_RIGHT[k], 'a')})"


@query(
    "agg_attention",
    over(
        "copart2",
        "SELECT dst AS node_id, " + ", ".join(f"round(sum(exp(e{k}) * h{i}) / sum(exp(e{k})), 4) AS v{k * D + i}" for k in range(2) for i in range(D)) + " FROM scored GROUP BY 1",
        FEATURES
        + ", looped AS (SELECT src, dst FROM arcs UNION ALL SELECT node_id, node_id FROM nodes), scored AS (SELECT dst, "
        + ", ".join(f"a.h{i}" for i in range(D))
        + ", "
        + ", ".join(f"CASE WHEN {_raw(k)} > 0 THEN {_raw(k)} ELSE {_raw(k)} * 0.2 END AS e{k}" for k in range(2))
        + " FROM looped JOIN h a ON a.node_id = src JOIN h b ON b.node_id = dst)",
    ),
)
def _(spark, sf):
    g = G.copart2(spark, sf)
    return _wide(M.attention(g, M.integer_features(g.nodes, D), D, _LEFT, _RIGHT), 2 * D, digits=4)


def _layer_sql(h: str, agg: str, layer: int, relu: bool, out: int = D) -> str:
    cells = []
    for j in range(out):
        s = " + ".join(f"{h}.h{i} * {weight(2 * layer, i, j)} + {agg}.v{i} * {weight(2 * layer + 1, i, j)}" for i in range(D))
        cells.append((f"greatest({s}, 0)" if relu else f"({s})") + f"::BIGINT AS h{j}")
    return f"SELECT {h}.node_id, {', '.join(cells)} FROM {h} JOIN {agg} USING (node_id)"


def _forward_sql(arcs: str = "arcs") -> str:
    agg = lambda h: f"SELECT nodes.node_id, {', '.join(f'coalesce(sum(h{i}), 0) AS v{i}' for i in range(D))} FROM nodes LEFT JOIN {arcs} ON dst = nodes.node_id LEFT JOIN {h} x ON x.node_id = src GROUP BY 1"
    return f"{FEATURES}, g1 AS ({agg('h')}), h1 AS ({_layer_sql('h', 'g1', 0, True)}), g2 AS ({agg('h1')}), h2 AS ({_layer_sql('h1', 'g2', 1, False)})"


@query("layer_int", over("copart2", "SELECT * FROM h1", _forward_sql()))
def _(spark, sf):
    g = G.copart2(spark, sf)
    h = M.integer_features(g.nodes, D)
    return _wide(M.update(h, M.aggregate(g, h, D), D, M.integer_weights(0, D, D), M.integer_weights(1, D, D)), D, "h", "h")


@query("forward2_sum_int", over("copart2", "SELECT * FROM h2", _forward_sql()))
def forward2(spark, sf):
    return _wide(M.forward_integer(G.copart2(spark, sf), D, D), D, "h", "h")


@query("forward2_shared_docsim", over("docsim", "SELECT * FROM h2", _forward_sql()))
def forward_shared(spark, sf):
    """Layer-shared forward: each layer is computed once by the part that owns a node; only halo rows move."""
    from ..operators.train import routes

    g = G.docsim(spark, sf)
    g = G.Graph(g.nodes, cut(g.arcs, "arcs"))
    parts = cut(P.multilevel(g, N), "parts")
    sends = cut(routes(g, parts), "routes")
    at = parts.select(F.col("node_id").alias("dst"), "part_id")
    arcs = cut(g.arcs.join(at, "dst"), "part-arcs")
    h = M.integer_features(g.nodes, D)
    for k in range(2):
        held = h.join(parts, "node_id").unionByName(h.join(sends, "node_id"))
        rows = arcs.join(held.select(F.col("node_id").alias("src"), "part_id", "h"), ["part_id", "src"])
        sums = rows.groupBy("dst").agg(*[F.sum(F.element_at("h", i + 1)).alias(f"_{i}") for i in range(D)])
        a = g.nodes.join(sums.withColumnRenamed("dst", "node_id"), "node_id", "left").select("node_id", F.array(*[F.coalesce(f"_{i}", F.lit(0)) for i in range(D)]).alias("a"))
        h = M.update(h, a, D, M.integer_weights(2 * k, D, D), M.integer_weights(2 * k + 1, D, D), relu=k == 0)
    return _wide(h, D, "h", "h")


@query("isolated_forward", over("copart2", "SELECT * FROM h2", RAND + ", inside AS (SELECT src, dst FROM ends WHERE p_src = p_dst), " + _forward_sql("inside")))
def _(spark, sf):
    g, parts = _rand(spark, sf)
    return _wide(M.forward_integer(G.Graph(g.nodes, P.ends(g.arcs, parts).where("p_src = p_dst").select("src", "dst")), D, D), D, "h", "h")


_SCALED = "s AS (SELECT node_id, " + ", ".join(f"h{i} / 1000.0::DOUBLE AS z{i}" for i in range(D)) + f", {mix_sql('node_id', 3)} % {D} AS label FROM h2)"


def _logits(spark, sf):
    g = G.copart2(spark, sf)
    h = M.forward_integer(g, D, D).select("node_id", F.transform("h", lambda x: x / 1000.0).alias("h"))
    return g, h, g.nodes.select("node_id", F.pmod(mix(F.col("node_id"), 3), F.lit(D)).cast("int").alias("label"))


@query("loss_ce", over("copart2", "SELECT node_id, round(ln(" + " + ".join(f"exp(z{i} - m)" for i in range(D)) + ") + m - CASE label " + " ".join(f"WHEN {i} THEN z{i}" for i in range(D)) + " END, 4) AS loss FROM (SELECT *, greatest(" + ", ".join(f"z{i}" for i in range(D)) + ") AS m FROM s)", _forward_sql() + ", " + _SCALED))
def _(spark, sf):
    _, h, label = _logits(spark, sf)
    return M.cross_entropy(h, label, D).select("node_id", F.round("loss", 4).alias("loss"))


_ARGMAX = "CASE " + " ".join(f"WHEN z{i} = greatest({', '.join(f'z{j}' for j in range(D))}) THEN {i}" for i in range(D)) + " END"


@query("accuracy", over("copart2", f"SELECT split, round(avg(({_ARGMAX} = label)::INT), 6) AS accuracy, count(*) AS n FROM (SELECT *, CASE WHEN {mix_sql('node_id')} % 10 < 6 THEN 'train' WHEN {mix_sql('node_id')} % 10 < 8 THEN 'valid' ELSE 'test' END AS split FROM s) GROUP BY 1", _forward_sql() + ", " + _SCALED))
def _(spark, sf):
    _, h, label = _logits(spark, sf)
    s = F.pmod(mix(F.col("node_id")), F.lit(10))
    split = F.when(s < 6, "train").when(s < 8, "valid").otherwise("test")
    rows = M.predict(h).join(label, "node_id").select(split.alias("split"), (F.col("predicted") == F.col("label")).cast("int").alias("hit"))
    return rows.groupBy("split").agg(F.round(F.avg("hit"), 6).alias("accuracy"), F.count(F.lit(1)).alias("n"))


@query("grad_inputs_int", over("copart2", _sum_sql().replace("ON dst = nodes.node_id", "ON src = nodes.node_id").replace("h.node_id = src", "h.node_id = dst"), FEATURES))
def _(spark, sf):
    g = G.copart2(spark, sf)
    return _wide(M.backward_inputs(g, M.integer_features(g.nodes, D), D), D)


_CELLS = " UNION ALL ".join(f"SELECT {i} AS i, {j} AS j, sum(h.h{i} * h1.h{j})::BIGINT AS g FROM h JOIN h1 USING (node_id)" for i in range(D) for j in range(D))


def _grads(spark, sf):
    g = G.copart2(spark, sf)
    h = M.integer_features(g.nodes, D)
    return M.parameter_gradient(h, M.update(h, M.aggregate(g, h, D), D, M.integer_weights(0, D, D), M.integer_weights(1, D, D)), D, D)


query("grad_params_int", over("copart2", _CELLS, _forward_sql()))(_grads)


@query("sgd_step", over("copart2", f"SELECT i, j, round(((7 * i + 13 * j) % 11 - 5) - 0.000001::DOUBLE * g, 6) AS w FROM ({_CELLS})", _forward_sql()))
def _(spark, sf):
    g = _grads(spark, sf)
    return M.sgd(g.select("i", "j", (F.pmod(7 * F.col("i") + 13 * F.col("j"), F.lit(11)) - 5).alias("w")), g, 1e-6).select("i", "j", F.round("w", 6).alias("w"))


_PART_GRADS = RANDOM + f", {FEATURES}, pg AS (SELECT part_id, count(*) AS n, " + ", ".join(f"sum(h{i})::DOUBLE / count(*) AS g{i}" for i in range(D)) + " FROM h JOIN parts USING (node_id) GROUP BY 1)"


def _part_grads(spark, sf):
    g, parts = _rand(spark, sf)
    sums = M.integer_features(g.nodes, D).join(parts, "node_id").groupBy("part_id").agg(F.count(F.lit(1)).alias("n"), *[F.avg(F.element_at("h", i + 1)).alias(f"g{i}") for i in range(D)])
    return sums.select("part_id", "n", F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(0).alias("j"), F.col(f"g{i}").alias("g")) for i in range(D)])).alias("c")).select("part_id", "n", "c.*")


for _how, _f in (("weighted", "sum(g{0} * n) / sum(n)"), ("plain", "avg(g{0})")):
    query(f"combine_{_how}", over("copart2", " UNION ALL ".join(f"SELECT {i} AS i, 0 AS j, round({_f.format(i)}, 6) AS g FROM pg" for i in range(D)), _PART_GRADS))(
        lambda spark, sf, how=_how: M.combine(_part_grads(spark, sf), how).select("i", "j", F.round("g", 6).alias("g"))
    )


@query("link_scores", over("copart2", "SELECT src, dst, (" + " + ".join(f"a.h{i} * b.h{i}" for i in range(D)) + ")::BIGINT AS score FROM arcs JOIN h a ON a.node_id = src JOIN h b ON b.node_id = dst WHERE src < dst", FEATURES))
def _(spark, sf):
    g = G.copart2(spark, sf)
    return M.link_scores(M.integer_features(g.nodes, D), g.arcs.where("src < dst"))


@query(
    "receptive_2hop",
    over("copart2", "SELECT seed, node_id, min(hop)::INT AS hop FROM (SELECT node_id AS seed, node_id, 0 AS hop FROM seeds UNION ALL SELECT dst, src, 1 FROM arcs SEMI JOIN seeds ON dst = node_id UNION ALL SELECT a.dst, b.src, 2 FROM arcs a JOIN arcs b ON b.dst = a.src SEMI JOIN seeds ON a.dst = node_id) GROUP BY 1, 2", "seeds AS (SELECT node_id FROM nodes)"),
)
def _(spark, sf):
    g = G.copart2(spark, sf)
    return M.receptive_field(g.arcs, g.nodes, 2)


# ---- partitions ---------------------------------------------------------------------------------

_FACTORS = "factors AS (SELECT part_id, count(*) AS nodes, (SELECT count(*) FROM ends WHERE p_dst = part_id) AS edges, (SELECT count(DISTINCT src) FROM ends WHERE p_dst = part_id AND p_src <> part_id) AS halo FROM parts GROUP BY 1)"
for _name in ASSIGN:
    for _g in ("copart2", "docsim"):
        query(f"cost_factors_{_name}_{_g}", over(_g, "SELECT part_id::INT AS part_id, nodes, edges, halo FROM factors", f"{ASSIGN[_name]}, {ENDS}, {_FACTORS}"))(
            lambda spark, sf, name=_name, graph=_g: P.cost_factors(G.BUILDERS[graph](spark, sf), MAKE[name](G.BUILDERS[graph](spark, sf)))
        )
    query(
        f"cost_summary_{_name}",
        over(
            "copart2",
            "SELECT max(nodes) AS max_nodes, max(edges) AS max_degree, sum(halo)::BIGINT AS total_halo, max(halo) AS max_halo, round(1 - min(halo)::DOUBLE / max(halo), 6) AS halo_gap, round(max(nodes) / avg(nodes), 6) AS imbalance_nodes, round(max(edges) / avg(edges), 6) AS imbalance_edges FROM factors",
            f"{ASSIGN[_name]}, {ENDS}, {_FACTORS}",
        ),
    )(lambda spark, sf, name=_name: P.cost_summary(P.cost_factors(G.copart2(spark, sf), MAKE[name](G.copart2(spark, sf)))))


@query("edge_cut", over("copart2", "SELECT count_if(p_src <> p_dst)::BIGINT AS cut_arcs, count(*) AS arcs FROM ends", RAND))
def _(spark, sf):
    return P.edge_cut(*_rand(spark, sf))


_TRAFFIC = "SELECT p_src::INT AS p_src, p_dst::INT AS p_dst, count(DISTINCT src) AS rows FROM ends WHERE p_src <> p_dst GROUP BY ALL"


@query("traffic_matrix", over("copart2", _TRAFFIC, RAND))
def _(spark, sf):
    return P.traffic(*_rand(spark, sf))


@query("halo_out", over("copart2", f"SELECT p_src AS part_id, sum(rows)::BIGINT AS halo_out FROM ({_TRAFFIC}) GROUP BY 1", RAND))
def _(spark, sf):
    return P.halo_out(*_rand(spark, sf))


@query("layer_bytes", over("copart2", "SELECT part_id::INT AS part_id, layer, (halo * width * 4)::BIGINT AS bytes FROM factors, (VALUES (0, 64), (1, 16)) w(layer, width)", f"{RAND}, {_FACTORS}"))
def _(spark, sf):
    return P.layer_bytes(P.cost_factors(*_rand(spark, sf)), [64, 16])


for _hops in (1, 2, 3):
    _clauses = RANDOM + ", c0 AS (SELECT part_id, node_id FROM parts)" + "".join(f", c{k} AS (SELECT part_id, node_id FROM c{k - 1} UNION SELECT part_id, src FROM c{k - 1} JOIN arcs ON dst = node_id)" for k in range(1, _hops + 1))
    query(f"replication_factor_{_hops}", over("copart2", f"SELECT count(*) AS copies, (SELECT count(*) FROM nodes) AS nodes, round(count(*)::DOUBLE / (SELECT count(*) FROM nodes), 6) AS factor FROM c{_hops}", _clauses))(lambda spark, sf, hops=_hops: P.replication(*_rand(spark, sf), hops))

_AFF = "aff AS (SELECT src AS node_id, part_id, count(*) AS cnt FROM arcs JOIN parts ON dst = parts.node_id GROUP BY ALL)"


@query("affinity", over("copart2", "SELECT node_id, part_id::INT AS part_id, cnt FROM aff", f"{RANDOM}, {_AFF}"))
def _(spark, sf):
    return P.affinity(*_rand(spark, sf))


_MOVED = f"was AS (SELECT node_id, {mix_sql('node_id')} % {N} AS part_id FROM nodes), parts AS (SELECT node_id, CASE WHEN node_id % 10 = 0 THEN (part_id + 1) % {N} ELSE part_id END AS part_id FROM was)"


@query("affinity_after_moves", over("copart2", "SELECT node_id, part_id::INT AS part_id, cnt FROM aff", f"{_MOVED}, {_AFF}"))
def _(spark, sf):
    g, parts = _rand(spark, sf)
    moves = parts.where("node_id % 10 = 0").select("node_id", F.col("part_id").alias("p_from"), F.pmod(F.col("part_id") + 1, F.lit(N)).cast("int").alias("p_to"))
    return P.apply_moves(P.affinity(g, parts), g, moves)


_REMOTE = "remote AS (SELECT n.node_id, part_id, (SELECT count(*) FROM ends WHERE dst = n.node_id AND p_src <> n.part_id) AS remote FROM parts n)"


@query("remote_degree", over("copart2", "SELECT part_id::INT AS part_id, node_id, remote FROM remote", f"{RAND}, {_REMOTE}"))
def _(spark, sf):
    return O.remote_neighbours(*_rand(spark, sf))


@query(
    "swap_round_1",
    over(
        "copart2",
        "SELECT hi.part_id::INT AS p_max, lo.part_id::INT AS p_min, (SELECT node_id FROM remote WHERE part_id = hi.part_id ORDER BY remote DESC, node_id LIMIT 1) AS v_max,"
        " (SELECT n.node_id FROM parts n WHERE n.part_id = lo.part_id ORDER BY (SELECT count(*) FROM ends WHERE dst = n.node_id AND p_src <> hi.part_id), n.node_id LIMIT 1) AS v_min"
        " FROM (SELECT part_id FROM factors ORDER BY halo DESC, part_id LIMIT 1) hi, (SELECT part_id FROM factors ORDER BY halo, part_id LIMIT 1) lo",
        f"{RAND}, {_FACTORS}, {_REMOTE}",
    ),
)
def _(spark, sf):
    g, parts = _rand(spark, sf)
    counters = cut(P.affinity(g, parts), "affinity")
    sizes = sorted((x["halo"], x["part_id"]) for x in P.halo_sizes(counters, parts, N).collect())
    p_max, p_min = min(p for h, p in sizes if h == sizes[-1][0]), sizes[0][1]
    out, other = P.swap_candidates(counters, parts, g.degrees(), p_max, p_min)
    a = out.orderBy(F.desc("remote"), "node_id").limit(1).select(F.lit(p_max).alias("p_max"), F.lit(p_min).alias("p_min"), F.col("node_id").alias("v_max"))
    return a.join(other.orderBy("remote", "node_id").limit(1).select(F.lit(p_max).alias("p_max"), F.col("node_id").alias("v_min")), "p_max").select("p_max", "p_min", "v_max", "v_min")


@query("swap_trace")
def _(spark, sf):
    g, parts = _rand(spark, sf)
    _, trace = P.rebalance(G.Graph(cut(g.nodes), cut(g.arcs)), cut(parts), N, max_rounds=12)
    return spark.createDataFrame([(*r, trace.reason) for r in trace.rounds], "round int, max_halo long, min_halo long, gap double, reason string")


@query("heavy_edge_match", over("copart2", "SELECT a.node_id, a.mate FROM choice a JOIN choice b ON a.node_id = b.mate AND a.mate = b.node_id WHERE a.node_id < a.mate", "choice AS (SELECT dst AS node_id, src AS mate FROM (SELECT dst, src, row_number() OVER (PARTITION BY dst ORDER BY (src + dst) % 7 DESC, src) AS n FROM arcs) WHERE n = 1)"))
def _(spark, sf):
    g = G.copart2(spark, sf)
    return P.heavy_matches(g.arcs.withColumn("weight", F.pmod(F.col("src") + F.col("dst"), F.lit(7))))


def _partitioned(kind):
    def run(spark, sf):
        g = G.docsim(spark, sf)
        g = G.Graph(cut(g.nodes), cut(g.arcs, "arcs"))
        if kind == "multi":
            parts = P.multilevel(g, N)
        elif kind == "mincut":
            parts = P.multilevel(g, N, balance_degree=False)
        elif kind == "full":
            parts, _ = P.locality_aware(g, N, max_rounds=12)
        else:
            parts, _ = P.rebalance(g, cut(P.random_parts(g.nodes, N)), N, max_rounds=12, batch=8)
        return P.cost_factors(g, cut(parts, "parts"))

    return run


for _kind in ("multi", "mincut", "full", "stage2_only"):
    query(f"partition_{_kind}")(_partitioned(_kind))


@query("partitioner_comparison")
def _(spark, sf):
    """The partitioners side by side: which has the least total and largest halo."""
    g = G.docsim(spark, sf)
    g = G.Graph(cut(g.nodes), cut(g.arcs, "arcs"))
    made = {k: f(g) for k, f in MAKE.items()} | {"mincut": P.multilevel(g, N, balance_degree=False), "multiconstraint": P.multilevel(g, N)}
    made["locality_aware"], _ = P.rebalance(g, made["multiconstraint"], N, max_rounds=12, degree_slack=0.05)
    out = None
    for k, parts in made.items():
        row = P.cost_summary(P.cost_factors(g, parts)).select(F.lit(k).alias("partitioner"), "*")
        out = row if out is None else out.unionByName(row)
    return out


# ---- orders, bins, schedules --------------------------------------------------------------------


@query("components_turns", over("turns", "SELECT node_id, min(node_id) OVER (PARTITION BY node_id // 1024, grp) AS component FROM (SELECT node_id, node_id - row_number() OVER (PARTITION BY node_id // 1024 ORDER BY node_id) AS grp FROM nodes)"))
def _(spark, sf):
    g = G.turns(spark, sf)
    return O.components(g, g.nodes.select("node_id", F.lit(0).alias("part_id")))


@query("bfs_levels_turns", over("turns", "SELECT node_id, (node_id - min(node_id) OVER (PARTITION BY node_id // 1024, grp))::INT AS level FROM (SELECT node_id, node_id - row_number() OVER (PARTITION BY node_id // 1024 ORDER BY node_id) AS grp FROM nodes)"))
def _(spark, sf):
    g = G.turns(spark, sf)
    return O.levels(g, g.nodes.select("node_id", F.lit(0).alias("part_id")))


@query("bfs_order_geo")
def _(spark, sf):
    g, parts = _rand(spark, sf, G.geo)
    return O.breadth_first(g, parts)


_LIST = "lst AS (SELECT part_id, node_id, (remote > 0) AS is_boundary, row_number() OVER (PARTITION BY part_id ORDER BY (remote > 0) DESC, node_id) - 1 AS pos FROM remote)"


def _listed(spark, sf, by="boundary"):
    g, parts = _rand(spark, sf)
    order = parts.select("node_id", F.col("node_id").alias("bfs_pos"))
    return g, parts, O.priority_list(g, parts, order, by)


@query("priority_list", over("copart2", "SELECT part_id::INT AS part_id, pos, node_id, is_boundary FROM lst", f"{RAND}, {_REMOTE}, {_LIST}"))
def _(spark, sf):
    return _listed(spark, sf)[2]


@query("priority_by_remote_degree", over("copart2", "SELECT part_id::INT AS part_id, row_number() OVER (PARTITION BY part_id ORDER BY remote DESC, node_id) - 1 AS pos, node_id, remote > 0 AS is_boundary FROM remote", f"{RAND}, {_REMOTE}"))
def _(spark, sf):
    return _listed(spark, sf, "remote_degree")[2]


@query(
    "bin_limits",
    over(
        "copart2",
        "SELECT layer::INT AS layer, bytes_a_node, greatest(1, 1048576 // 2 // bytes_a_node)::BIGINT AS node_limit FROM (SELECT layer, (4 * (a + b) + 4 * 8 * mean)::BIGINT AS bytes_a_node FROM deg, (VALUES (0, 64, 16), (1, 16, 16), (2, 16, 4)) t(layer, a, b))",
        "deg AS (SELECT CASE WHEN count(*) = 0 THEN 0 ELSE (count(*) + count(DISTINCT dst) - 1) // count(DISTINCT dst) END AS mean FROM arcs)",
    ),
)
def _(spark, sf):
    """Limits of the attention model's bins, whose scores take room for each head and neighbour of the graph's mean degree."""
    return O.graph_bin_limits(G.copart2(spark, sf), [64, 16, 16, 4], 1 << 20, heads=8)


_BINS = "bins AS (SELECT part_id, pos // 50 AS bin_id, node_id FROM lst)"


@query("pack_targets", over("copart2", "SELECT part_id::INT AS part_id, bin_id::BIGINT AS bin_id, node_id FROM bins", f"{RAND}, {_REMOTE}, {_LIST}, {_BINS}"))
def _(spark, sf):
    return O.pack(_listed(spark, sf)[2], 50)


@query("pack_consecutive", over("copart2", "SELECT part_id::INT AS part_id, ((row_number() OVER (PARTITION BY part_id ORDER BY node_id) - 1) // 50)::BIGINT AS bin_id, node_id FROM parts", RANDOM))
def _(spark, sf):
    return O.pack(_listed(spark, sf, "id")[2], 50)


@query(
    "bin_subgraph",
    over("copart2", "SELECT part_id::INT AS part_id, bin_id::BIGINT AS bin_id, node_id, 'target' AS role FROM bins UNION ALL SELECT part_id::INT, bin_id::BIGINT, src, 'context' FROM (SELECT DISTINCT part_id, bin_id, src FROM bins JOIN arcs ON dst = node_id) c WHERE NOT EXISTS (SELECT 1 FROM bins b WHERE b.part_id = c.part_id AND b.bin_id = c.bin_id AND b.node_id = c.src)", f"{RAND}, {_REMOTE}, {_LIST}, {_BINS}"),
)
def _(spark, sf):
    g, _, lst = _listed(spark, sf)
    return O.bin_subgraph(O.pack(lst, 50), g)


@query("pack_closure")
def _(spark, sf):
    g, parts, lst = _listed(spark, sf)
    return O.pack_closure(g, parts, lst, 100)


@query("pack_subgraphs", over("turns", "SELECT 0 AS part_id, (before // 20)::BIGINT AS bin_id, node_id FROM (SELECT component, coalesce(sum(n) OVER (ORDER BY component ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before FROM (SELECT component, count(*) AS n FROM comp GROUP BY 1)) JOIN comp USING (component)", "comp AS (SELECT node_id, min(node_id) OVER (PARTITION BY node_id // 1024, grp) AS component FROM (SELECT node_id, node_id - row_number() OVER (PARTITION BY node_id // 1024 ORDER BY node_id) AS grp FROM nodes))"))
def _(spark, sf):
    g = G.turns(spark, sf)
    return O.pack_subgraphs(g, g.nodes.select("node_id", F.lit(0).alias("part_id")), 20)


@query("send_table", over("copart2", "SELECT p_src::INT AS part_id, src AS node_id, string_agg(DISTINCT p_dst::VARCHAR, ',' ORDER BY p_dst::VARCHAR) AS to_parts FROM ends WHERE p_src <> p_dst GROUP BY ALL", RAND))
def _(spark, sf):
    t = O.send_table(*_rand(spark, sf))
    return t.select("part_id", "node_id", F.array_join("to_parts", ",").alias("to_parts"))


@query("ready_times", over("copart2", "SELECT p.part_id::INT AS part_id, p.node_id, greatest(p.node_id % 97, coalesce(max(src % 97 + CASE WHEN p_src <> p_dst THEN 10 ELSE 0 END), 0))::BIGINT AS ready_at FROM parts p LEFT JOIN ends ON dst = p.node_id GROUP BY p.part_id, p.node_id", RAND))
def _(spark, sf):
    g, parts = _rand(spark, sf)
    return S.ready_times(g, g.nodes.select("node_id", F.pmod("node_id", F.lit(97)).alias("finish")), parts, 10)


@query("eager_bins", over("copart2", "SELECT part_id::INT AS part_id, (before // 100)::BIGINT AS bin_id, node_id FROM (SELECT part_id, node_id, coalesce(sum(node_id % 7 + 1) OVER (PARTITION BY part_id ORDER BY node_id % 97, node_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before FROM parts)", RANDOM))
def _(spark, sf):
    _, parts = _rand(spark, sf)
    return S.eager_bins(parts.select("part_id", "node_id", F.pmod("node_id", F.lit(97)).alias("ready_at"), (F.pmod("node_id", F.lit(7)) + 1).alias("footprint")), 100)


_COSTS = (
    "costs AS (SELECT part_id, bin_id, count(*) AS unload, count(*) + coalesce((SELECT count(DISTINCT src) FROM bins b JOIN arcs ON dst = node_id WHERE b.part_id = x.part_id AND b.bin_id = x.bin_id), 0) AS load,"
    " count(*) + coalesce((SELECT count(*) FROM bins b JOIN arcs ON dst = node_id WHERE b.part_id = x.part_id AND b.bin_id = x.bin_id), 0) AS compute,"
    " coalesce((SELECT count(*) FROM (SELECT DISTINCT node_id, p_dst FROM bins b JOIN ends ON src = node_id WHERE b.part_id = x.part_id AND b.bin_id = x.bin_id AND p_src <> p_dst)), 0) AS share FROM bins x GROUP BY 1, 2)"
)
_ALL = f"{RAND}, {_REMOTE}, {_LIST}, {_BINS}, {_COSTS}"


def _costs(spark, sf, by="boundary", graph=None):
    g, parts, lst = _listed(spark, sf, by)
    bins = cut(O.pack(lst, 50), "bins")
    return g, parts, bins, cut(S.bin_costs(g, parts, bins), "costs")


@query("bin_costs", over("copart2", "SELECT part_id::INT AS part_id, bin_id::BIGINT AS bin_id, load::BIGINT AS load, compute::BIGINT AS compute, unload, share::BIGINT AS share FROM costs", _ALL))
def _(spark, sf):
    return _costs(spark, sf)[3]


@query("pipeline_sequential", over("copart2", "SELECT (2 * max(total))::BIGINT AS makespan FROM (SELECT part_id, sum(load + compute + unload + share) AS total FROM costs GROUP BY 1)", _ALL))
def _(spark, sf):
    g, _, bins, costs = _costs(spark, sf)
    return S.makespan(S.simulate(costs, S.bin_inputs(g, bins), 2, "sequential"))


@query("pipeline_barrier", over("copart2", "SELECT (2 * max(total))::BIGINT AS makespan FROM (SELECT part_id, sum(load + compute + unload) + sum(share) AS total FROM costs GROUP BY 1)", _ALL))
def _(spark, sf):
    g, _, bins, costs = _costs(spark, sf)
    return S.makespan(S.simulate(costs, S.bin_inputs(g, bins), 2, "barrier"))


@query(
    "queue_finish",
    over(
        "copart2",
        "SELECT part_id::INT AS part_id, bin_id::BIGINT AS bin_id, (p + max(load - p + compute) OVER w)::BIGINT AS finish FROM (SELECT *, sum(compute) OVER w AS p FROM costs WINDOW w AS (PARTITION BY part_id ORDER BY bin_id ROWS UNBOUNDED PRECEDING)) WINDOW w AS (PARTITION BY part_id ORDER BY bin_id ROWS UNBOUNDED PRECEDING)",
        _ALL,
    ),
)
def _(spark, sf):
    return S.queue_finish(_costs(spark, sf)[3], ["part_id"], "bin_id", "load", "compute", "finish").select("part_id", "bin_id", "finish")


@query("pipeline_ablation")
def _(spark, sf):
    """Makespans (simulated) of all policies; the sequential and inter-layer ones take bins of consecutive ids."""
    out = None
    made = {}
    for policy in S.POLICIES:
        by = "boundary" if policy in ("multi", "intra") else "id"
        if by not in made:
            made[by] = _costs(spark, sf, by)
        g, _, bins, costs = made[by]
        row = S.makespan(S.simulate(costs, S.bin_inputs(g, bins), 2, policy)).select(F.lit(policy).alias("policy"), "makespan")
        out = row if out is None else out.unionByName(row)
    return out


@query("utilisation_ticks")
def _(spark, sf):
    g, _, bins, costs = _costs(spark, sf)
    return S.utilisation(S.simulate(costs, S.bin_inputs(g, bins), 2, "multi"), 10, 5000)


_SEEDS = "seeds AS (SELECT node_id FROM nodes)"


def _blocks_sql(fanouts):
    out, front = [], "SELECT node_id FROM seeds"
    for k, f in enumerate(fanouts):
        out.append(f"f{k} AS ({front}), b{k} AS (SELECT {k} AS hop, dst, src FROM (SELECT dst, src, row_number() OVER (PARTITION BY dst ORDER BY {mix_sql('src * 31 + dst * 17', k)}, src) AS n FROM arcs SEMI JOIN f{k} ON dst = node_id) WHERE n <= {f})")
        front = f"SELECT node_id FROM f{k} UNION SELECT src FROM b{k}"
    return ", ".join([_SEEDS, *out]), " UNION ALL ".join(f"SELECT * FROM b{k}" for k in range(len(fanouts)))


def _sampled(fanouts):
    def run(spark, sf):
        g = G.copart2(spark, sf)
        return S.sample_blocks(g, g.nodes, list(fanouts))

    return run


for _f in ((25, 10), (25, 15, 10), (25, 20, 15, 10)):
    _more, _sel = _blocks_sql(_f)
    query("sample_blocks_" + "_".join(map(str, _f)), over("copart2", _sel, _more))(_sampled(_f))

_PICKS = ", ".join(f"p{k} AS (SELECT dst, src FROM (SELECT dst, src, row_number() OVER (PARTITION BY dst ORDER BY {mix_sql('src * 31 + dst * 17', k)}, src) AS n FROM arcs) WHERE n <= {f})" for k, f in enumerate((25, 10)))
_BATCHES = "batches AS (SELECT part_id, (row_number() OVER (PARTITION BY part_id ORDER BY node_id) - 1) // 200 AS batch, node_id FROM parts)"
_READ = "b0 AS (SELECT DISTINCT part_id, batch, src FROM batches JOIN p0 ON dst = node_id), f1 AS (SELECT part_id, batch, node_id FROM batches UNION SELECT part_id, batch, src FROM b0), b1 AS (SELECT DISTINCT part_id, batch, src FROM f1 JOIN p1 ON dst = node_id)"


@query("sample_fetch_dup", over("copart2", "SELECT count(*) AS fetched, count(DISTINCT src) AS nodes FROM (SELECT * FROM b0 UNION SELECT * FROM b1)", f"{RANDOM}, {_PICKS}, {_BATCHES}, {_READ}"))
def _(spark, sf):
    """Every node is a seed, in batches of 200 of a part."""
    g, parts = _rand(spark, sf)
    return S.sample_fetch(S.sample_batches(g, S.batches(parts, 200), [25, 10]))


@query("boundary_ratio_half", over("copart2", f"SELECT p_dst::INT AS part_id, count(DISTINCT src) AS halo, count(DISTINCT CASE WHEN {mix_sql('src', 5)} % 2 = 0 THEN src END) AS kept FROM ends WHERE p_src <> p_dst GROUP BY 1", RAND))
def _(spark, sf):
    far = P.ends(*(lambda g, p: (g.arcs, p))(*_rand(spark, sf))).where("p_src <> p_dst")
    return far.groupBy(F.col("p_dst").alias("part_id")).agg(F.countDistinct("src").alias("halo"), F.countDistinct(F.when(F.pmod(mix(F.col("src"), 5), F.lit(2)) == 0, F.col("src"))).alias("kept"))


@query("memory_fit", over("copart2", "SELECT part_id::INT AS part_id, bytes::BIGINT AS bytes, CASE WHEN bytes <= 400000 THEN 'ok' ELSE 'oom' END AS status FROM (SELECT part_id, (nodes + halo) * 4 * 96 + edges * 16 AS bytes FROM factors)", f"{RAND}, {_FACTORS}"))
def _(spark, sf):
    return S.fits(P.cost_factors(*_rand(spark, sf)), [64, 16, 16], 400_000)


# ---- measures on tables -------------------------------------------------------------------------

_RATES = "rates AS (SELECT l_linenumber AS run_id, l_suppkey % 8 AS part_id, l_quantity AS nodes, l_extendedprice AS seconds FROM lineitem)"


def _rates(spark, sf):
    return G.table(spark, sf, "lineitem").select(F.col("l_linenumber").alias("run_id"), F.pmod("l_suppkey", F.lit(8)).alias("part_id"), F.col("l_quantity").alias("nodes"), F.col("l_extendedprice").alias("seconds"))


@query("throughput_sum", f"WITH {_RATES} SELECT run_id, round(sum(rate), 6) AS throughput FROM (SELECT run_id, part_id, avg(nodes / seconds) AS rate FROM rates GROUP BY 1, 2) GROUP BY 1")
def _(spark, sf):
    return S.throughput(_rates(spark, sf))


@query("speedup_scaling", "WITH r AS (SELECT l_returnflag AS trainer, l_linenumber AS workers, round(sum(l_quantity), 2) AS throughput FROM lineitem GROUP BY 1, 2) SELECT trainer, workers, throughput, round(throughput / first_value(throughput) OVER w, 6) AS speedup, round(throughput / lag(throughput) OVER w, 6) AS doubling, round(workers::DOUBLE / first_value(workers) OVER w, 6) AS linear FROM r WINDOW w AS (PARTITION BY trainer ORDER BY workers)")
def _(spark, sf):
    return S.scaling(G.table(spark, sf, "lineitem").groupBy(F.col("l_returnflag").alias("trainer"), F.col("l_linenumber").alias("workers")).agg(F.round(F.sum("l_quantity"), 2).alias("throughput")))


@query("time_to_accuracy", "SELECT event_type AS trainer, min(CASE WHEN value >= 50 THEN event_id::DOUBLE END) AS seconds, max(value) AS best FROM events GROUP BY 1")
def _(spark, sf):
    return S.time_to_accuracy(G.table(spark, sf, "events").select(F.col("event_type").alias("trainer"), F.col("event_id").cast("double").alias("seconds"), F.col("value").alias("accuracy")), 50)


@query("straggler", f"WITH {_RATES} SELECT run_id, round(max(seconds) / avg(seconds), 6) AS straggler FROM rates GROUP BY 1")
def _(spark, sf):
    return S.straggler(_rates(spark, sf))


@query("rollup_report", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def _(spark, sf):
    return G.table(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("asof_params", "SELECT e.event_id, (SELECT max(p.event_id) FROM events p WHERE p.event_type = 'purchase' AND p.user_id = e.user_id AND p.ts <= e.ts) AS version FROM events e WHERE e.event_type = 'click'")
def _(spark, sf):
    """The last version before each event: a union and a running value, no range join."""
    from pyspark.sql import Window

    e = G.table(spark, sf, "events").where("event_type in ('click', 'purchase')").select("event_id", "ts", "user_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    at = F.max(F.when(F.col("event_type") == "purchase", F.col("event_id"))).over(w)
    return e.withColumn("version", at).where("event_type = 'click'").select("event_id", "version")


@query("training_curves")
def _(spark, sf):
    """The compared trainers on documents: languages as labels, shares of words by length as features."""
    from ..operators.train import curves

    g = G.docsim(spark, sf)
    docs = G.table(spark, sf, "documents")
    lang = {r["lang"]: i for i, r in enumerate(docs.select("lang").distinct().orderBy("lang").collect())}  # a few
    number = F.coalesce(*[F.when(F.col("lang") == k, F.lit(v)) for k, v in lang.items()])
    s = F.pmod(mix(F.col("doc_id")), F.lit(10))
    labels = docs.select(F.col("doc_id").alias("node_id"), number.alias("label"), F.when(s < 6, 0).when(s < 8, 1).otherwise(2).alias("split"))
    # weak features (word lengths only), so that neighbours matter
    parts3 = [F.regexp_count("text", F.lit(p)) / F.greatest(F.length("text"), F.lit(1)) for p in (r"\b\w{1,2}\b", r"\b\w{3,4}\b", r"\b\w{5,7}\b", r"\b\w{8,}\b")]
    features = docs.select(F.col("doc_id").alias("node_id"), F.array(*[p * 10 for p in parts3]).alias("h"))
    return curves(g, features, labels, P.random_parts(g.nodes, 8), len(lang), epochs=15)
