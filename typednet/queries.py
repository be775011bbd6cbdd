"""Registered queries: methods on workloads, applications and operators, with their SQL for DuckDB."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workload
from .methods.search import half_pairs, half_product, run, search
from .network import checkpointed, expand
from .operators import relational as rel
from .operators.emit import count_acyclic, count_leaves_factored, counter_table, emit_as, injective_rows, verify
from .operators.meet import meet_counts, part_network, twin_counts
from .operators.prune import preprune, violators
from .operators.stars import star_counts
from .oracle import acyclic_count_sql, match_sql, prefix_sql
from .pattern import RolePattern
from .plans import bounds as B
from .plans.order import connected_order, core_order
from .similarity import hetesim, pair_similarity, score_pairs, toy_patterns, with_score
from .sources import catalog

QUERIES: dict = {}
SQL: dict[str, str] = {}


def register(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql:
        SQL[name] = sql


def _net(spark, sf_dir, name, network=None, distinct=True):
    net = network or workload.PATTERNS[name][0]
    return catalog.load(spark, sf_dir, net, workload.relations_of(name), distinct)


def _rn(spark, sf_dir, name, network=None, distinct=True):
    return expand(_net(spark, sf_dir, name, network, distinct), workload.pattern(name))


def _sql(name: str, select: str | None = None, where: str = "", network: str | None = None) -> str:
    return match_sql(workload.pattern(name), catalog.oracle_relations(network or workload.PATTERNS[name][0]), select, where)


def _read(spark, sf_dir, name):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# ---- every search and baseline, as rows ----


def _rows(name: str, method: str, executor: str = "levelwise", order="usual", **options):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        steps = workload.ORDERS.get(name) if order == "usual" else order
        kernel = executor != "levelwise" or method == "failset"
        return run(_rn(spark, sf_dir, name, distinct=not kernel), method, steps, executor=executor, **options)

    return query


ROWS = [
    ("ordered", "triangle", {}), ("ordered", "local_supply", {}), ("ordered", "diamond", {}), ("ordered", "unfolded_geo", {}), ("ordered", "order_star", {}), ("ordered", "twin_triangle", {}),
    ("degeneracy", "triangle", {}), ("degeneracy", "local_supply", {}), ("edge_guard", "triangle", {}), ("edge_guard", "local_supply", {}), ("edge_guard", "diamond", {}), ("edge_guard", "twin_triangle", {}),
    ("bag_guard", "diamond", {"bags": [("order_1", "part_1", "supplier_1"), ("order_1", "customer_1", "nation_1", "supplier_1")]}), ("bag_guard", "local_supply", {}), ("star_guard", "triangle", {}), ("star_guard", "local_supply", {}), ("star_guard", "diamond", {}), ("star_guard", "unfolded_geo", {}),
    ("leapfrog", "triangle", {}), ("leapfrog", "local_supply", {}), ("spectral", "local_supply", {}), ("kernel_shell", "diamond", {}), ("kernel_shell", "local_supply", {}), ("failset", "local_supply", {}),
    ("chain", "chain3", {}), ("chain", "chain5", {}), ("layered", "unfolded_geo", {}), ("joined", "local_supply", {}), ("joined", "diamond", {}), ("flat_join", "triangle", {}), ("flat_join", "diamond", {}),
]
for _m, _p, _o in ROWS:
    register(f"{_m}_{_p}", _rows(_p, _m, **_o), _sql(_p))
register("star_guard_milp_diamond", _rows("diamond", "star_guard", cover="milp"), _sql("diamond"))
register("star_guard_enumerate_local_supply", _rows("local_supply", "star_guard", cover="enumerate"), _sql("local_supply"))
register("star_guard_joint_unfolded_geo", _rows("unfolded_geo", "star_joint", "local"), _sql("unfolded_geo"))
register("degeneracy_fixed_triangle", _rows("triangle", "degeneracy", adaptive=False), _sql("triangle"))
for _m in ("ordered", "edge_guard", "star_guard", "degeneracy", "leapfrog"):
    register(f"local_{_m}_local_supply", _rows("local_supply", _m, "local"), _sql("local_supply"))
register("local_edge_guard_triangle", _rows("triangle", "edge_guard", "local"), _sql("triangle"))
register("grid_edge_guard_triangle", _rows("triangle", "edge_guard", "grid"), _sql("triangle"))
register("grid_ordered_diamond", _rows("diamond", "ordered", "grid"), _sql("diamond"))
register("edge_guard_hub_safe_local_supply", _rows("local_supply", "edge_guard", cap=20), _sql("local_supply"))


def _coupled_counts(spark, sf_dir, method):
    """(x, y, n): the two halves of `coupled` meet at part and supplier."""
    return twin_counts(_rn(spark, sf_dir, "coupled"), ["part_1", "supplier_1"], ("customer_1", "customer_2"), method)


def _pairs(method):
    return lambda s, d: _coupled_counts(s, d, method).select(F.col("x").alias("customer_1"), F.col("y").alias("customer_2"), "n")


PAIRS = "customer_1, customer_2, count(*) as n"
for _m in ("ordered", "edge_guard", "star_guard", "kernel_shell"):
    register(f"{_m}_coupled_pairs", _pairs(_m), _sql("coupled", PAIRS, "group by customer_1, customer_2"))


def _half(name, middle):
    def query(spark, sf_dir):
        return half_product(_rn(spark, sf_dir, name), ("customer_1", "customer_2"), middle)

    return query


register("half_product_shared_part", _half("shared_part", "part_1"), _sql("shared_part", "customer_1 as x, customer_2 as y, count(*) as n", "group by customer_1, customer_2"))


# ---- counts without enumeration, existence, forms of the answer ----

for _p in ("chain3", "chain5", "chain7", "shared_supp", "shared_part", "order_star"):
    register(f"count_{_p}", lambda s, d, p=_p: count_acyclic(_rn(s, d, p)), _sql(_p, "count(*) as n_matches") if _p != "chain7" else None)
SQL["count_chain7"] = """with l as (select distinct l_orderkey, l_partkey, l_suppkey from lineitem), ps as (select distinct l_partkey p, l_suppkey s from lineitem), op as (select distinct l_orderkey o, l_partkey p from lineitem),
a as (select c_nationkey n, count(*) as c from op join orders on o_orderkey = op.o join customer on c_custkey = o_custkey join part on p_partkey = op.p group by c_nationkey),
b as (select s_nationkey n, count(*) as c from ps join supplier on s_suppkey = ps.s join part on p_partkey = ps.p group by s_nationkey)
select cast(coalesce(sum(a.c * b.c), 0) as bigint) as n_matches from a join b on a.n = b.n"""
register("count_factored_order_star", lambda s, d: count_leaves_factored(_rn(s, d, "order_star")), _sql("order_star", "count(*) as n_matches"))
register("count_factored_chain3", lambda s, d: count_leaves_factored(_rn(s, d, "chain3")), _sql("chain3", "count(*) as n_matches"))
register("count_factored_coupled", lambda s, d: count_leaves_factored(_rn(s, d, "coupled"), "edge_guard"), _sql("coupled", "count(*) as n_matches"))


def _user_square(spark, sf_dir):
    """Counts per user: the other users are counted per event type and day, and no pair of users is made."""
    return meet_counts(_rn(spark, sf_dir, "user_square"), ["event_1", "day_1"], ["user_1"], "ordered")


register("count_user_square", _user_square, _sql("user_square", "user_1, count(*) as n", "group by user_1"))


def _doc_square(spark, sf_dir):
    """One row per document and class: documents of one language, source and quality all match each other.

    class_id is the smallest document of the class, n_links its size: the document's matches, itself included.
    """
    shared = ["source_1", "lang_1", "quality_1"]
    net = part_network(_rn(spark, sf_dir, "doc_square"), ["doc_1"])
    docs = run(net, "edge_guard", ["doc_1", *shared]).dropna(subset=shared)
    classes = docs.groupBy(*shared).agg(F.min("doc_1").alias("class_id"), F.count("*").alias("n_links"))
    return docs.join(classes, shared).select("doc_1", *shared, "class_id", "n_links")


register("doc_square_rows", _doc_square, _sql("doc_square", "doc_1, source_1, lang_1, quality_1, min(doc_2) as class_id, count(*) as n_links", "group by doc_1, source_1, lang_1, quality_1"))
register("brand_square_counts", lambda s, d: meet_counts(_rn(s, d, "brand_square"), ["supplier_1", "brand_1"], ["supplier_1"], "ordered"), _sql("brand_square", "supplier_1, count(*) as n", "group by supplier_1"))
register("exists_diamond", lambda s, d: emit_as(run(_rn(s, d, "diamond"), "ordered", workload.ORDERS["diamond"]), workload.pattern("diamond"), "exists"), _sql("diamond", "count(*) > 0 as found"))
register("injective_twin_triangle", lambda s, d: injective_rows(run(_rn(s, d, "twin_triangle"), "ordered", workload.ORDERS["twin_triangle"]), workload.pattern("twin_triangle")), _sql("twin_triangle", None, "where order_1 <> order_2"))


def _verify(spark, sf_dir):
    rn = _rn(spark, sf_dir, "local_supply")
    return verify(run(rn, "star_guard", workload.ORDERS["local_supply"]), rn)


register("verify_local_supply", _verify, _sql("local_supply", "count(*) as n_rows, count(*) as n_valid, cast(0 as bigint) as n_repeated"))


def _counters(method):
    def query(spark, sf_dir):
        levels: list[DataFrame] = []
        run(_rn(spark, sf_dir, "local_supply"), method, workload.ORDERS["local_supply"], levels)
        return counter_table(method, levels)

    return query


for _m in ("ordered", "edge_guard", "star_guard", "bag_guard"):
    register(f"counters_{_m}_local_supply", _counters(_m))


# ---- preparation ----


def _partials(method, name):
    """(depth, role, partials): prefixes that `ordered` enters, or that a guarded search keeps."""

    def query(spark, sf_dir):
        levels: list[DataFrame] = []
        run(_rn(spark, sf_dir, name), method, _order(name), levels)
        return reduce(DataFrame.union, [df.agg(F.count("*").alias("partials")).select(F.lit(i).cast("long").alias("depth"), F.lit(df.columns[-1]).alias("role"), "partials") for i, df in enumerate(levels, 1)])

    return query


def _order(name):
    return connected_order(workload.pattern(name), workload.ORDERS.get(name))


def _partials_sql(name, entered):
    r, p, order = catalog.oracle_relations("retail"), workload.pattern(name), _order(name)
    return " union all ".join(f"select cast({i} as bigint) as depth, '{role}' as role, n as partials from ({prefix_sql(p, r, order, i, entered)})" for i, role in enumerate(order, 1))


for _p in ("triangle", "local_supply", "diamond"):
    register(f"partials_ordered_{_p}", _partials("ordered", _p), _partials_sql(_p, True))
    register(f"partials_edge_guard_{_p}", _partials("edge_guard", _p), _partials_sql(_p, False))
    # pre-pruning in front of a search, and the same search without it
    for _m in ("ordered", "edge_guard", "star_guard"):
        register(f"pruned_{_m}_{_p}", lambda s, d, p=_p, m=_m: search(_net(s, d, p), workload.pattern(p), method=m, order=_order(p), prune=True), _sql(_p))
register("unpruned_star_guard_diamond", lambda s, d: search(_net(s, d, "diamond"), workload.pattern("diamond"), method="star_guard", order=_order("diamond"), prune=False), _sql("diamond"))
register("guards_off_diamond", _rows("diamond", "edge_guard", guards=False), _sql("diamond"))


MIDDLES = {"twin_triangle": ["part_1", "supplier_1"]}  # counted by parts that meet there: the lists of orders per supplier are too long for rows


def _sweep(patterns: dict, methods: tuple[str, ...], network: str = "retail"):
    """(value, pattern, method, n_matches) over one axis of the experiments."""

    def query(spark, sf_dir):
        rows = []
        for value, name in patterns.items():
            rn = _rn(spark, sf_dir, name, network)
            for m in methods:
                if name in MIDDLES:
                    n = meet_counts(rn, MIDDLES[name], [], m).withColumnRenamed("n", "n_matches")
                else:
                    n = run(rn, m, _order(name)).agg(F.count("*").alias("n_matches"))
                rows.append(checkpointed(n.select(F.lit(float(value)).alias("value"), F.lit(name).alias("pattern"), F.lit(m).alias("method"), "n_matches")))
                del n
                spark.sparkContext._jvm.System.gc()  # shuffle files of a count that is done go only when its plan is collected
        return reduce(DataFrame.union, rows)

    return query


def _sweep_sql(patterns: dict, methods: tuple[str, ...], network: str = "retail") -> str:
    counts = " union all ".join(f"select cast({float(v)} as double) as value, '{n}' as pattern, n_matches from ({_sql(n, 'count(*) as n_matches', network=network)})" for v, n in patterns.items())
    return f"select value, pattern, method, n_matches from ({counts}) cross join (values {', '.join(f'({chr(39)}{m}{chr(39)})' for m in methods)}) t(method)"


SWEPT = ("ordered", "edge_guard", "star_guard")
for _axis, _of in (("size", workload.SIZE_SWEEP), ("density", workload.DENSITY_SWEEP), ("diameter", workload.DIAMETER_SWEEP)):
    _cut = {v: n for v, n in _of.items() if n not in ("coupled", "chain7")}  # these two only by counts: see count_chain7, *_coupled_pairs
    register(f"sweep_{_axis}", _sweep(_cut, SWEPT), _sweep_sql(_cut, SWEPT))


def _after(network):
    def query(spark, sf_dir):
        rn, _ = preprune(_rn(spark, sf_dir, "local_supply", network))
        return reduce(DataFrame.union, [rn.vertices(r).agg(F.count("*").alias("n")).select(F.lit(r).alias("role"), "n") for r in rn.pattern.roles])

    return query


def _violators_sql(network: str) -> str:
    p, r, parts = workload.pattern("local_supply"), catalog.oracle_relations(network), []
    for role in p.roles:
        cols = [f"select {'src' if e.a == role else 'dst'} as v from ({r[e.relation]})" for e in p.edges if role in (e.a, e.b)]
        parts.append(f"select '{role}' as role, v from (({' union '.join(cols)}) except ({' intersect '.join(cols)}))")
    return f"select role, count(*) as n from ({' union all '.join(parts)}) group by role"


def _prune_sql(network: str) -> str:
    r = catalog.oracle_relations(network)
    oc, os, cn, sn = r["order_customer"], r["order_supp"], r["cust_nation"], r["supp_nation"]
    # three rounds reach the fixpoint on these slices
    text = f"with oc0 as ({oc}), os0 as ({os}), cn0 as ({cn}), sn0 as ({sn})"
    for i in range(4):
        text += f""", o{i} as (select src from oc{i} intersect select src from os{i}), c{i} as (select dst as v from oc{i} intersect select src from cn{i}),
        s{i} as (select dst as v from os{i} intersect select src from sn{i}), n{i} as (select dst as v from cn{i} intersect select dst from sn{i}),
        oc{i + 1} as (select * from oc{i} where src in (select src from o{i}) and dst in (select v from c{i})), os{i + 1} as (select * from os{i} where src in (select src from o{i}) and dst in (select v from s{i})),
        cn{i + 1} as (select * from cn{i} where src in (select v from c{i}) and dst in (select v from n{i})), sn{i + 1} as (select * from sn{i} where src in (select v from s{i}) and dst in (select v from n{i}))"""
    return text + " select 'order_1' as role, count(distinct src) as n from oc4 union all select 'customer_1', count(distinct dst) from oc4 union all select 'supplier_1', count(distinct src) from sn4 union all select 'nation_1', count(distinct dst) from sn4"


for _n, _tag in (("retail", ""), ("retail_slice", "slice_")):  # whole tables, and the predicate feature beside them
    register(f"preprune_{_tag}local_supply", _after(_n), _prune_sql(_n))
    register(f"violators_{_tag}local_supply", lambda s, d, n=_n: violators(_rn(s, d, "local_supply", n)).groupBy("role").agg(F.count("*").alias("n")), _violators_sql(_n))
register("preprune_slice_matches", lambda s, d: run(preprune(_rn(s, d, "local_supply", "retail_slice"))[0], "edge_guard", workload.ORDERS["local_supply"]), _sql("local_supply", network="retail_slice"))
register("edge_sizes_coupled", lambda s, d: s.createDataFrame([("+".join(p), n) for p, n in B.edge_sizes(_rn(s, d, "coupled")).items()], "item string, n long"),
         " union all ".join(f"select '{e.a}+{e.b}' as item, count(*) as n from ({catalog.oracle_relations('retail')[e.relation]})" for e in workload.pattern("coupled").edges))


def _star_sql(name: str) -> str:
    p, r = workload.pattern(name), catalog.oracle_relations(workload.PATTERNS[name][0])
    parts = []
    for c in p.roles:
        joins, mult = "", []
        for i, s in enumerate(p.neighbours(c)):
            e = next(x for x in p.edges if {x.a, x.b} == {c, s})
            col = "src" if e.a == c else "dst"
            joins += f"{' join' if i else ''} (select {col} as v, count(*) as d from ({r[e.relation]}) group by {col}) t{i}" + (f" on t0.v = t{i}.v" if i else "")
            mult.append(f"t{i}.d")
        parts.append(f"select '{c}' as centre, cast(coalesce(sum({' * '.join(mult)}), 0) as double) as stars, count(*) as centres from {joins}")
    return " union all ".join(parts)


for _p in ("coupled", "triangle", "diamond"):
    register(f"star_counts_{_p}", lambda s, d, p=_p: star_counts(_rn(s, d, p)), _star_sql(_p))


# ---- bounds ----


def _bound_rows(name):
    def query(spark, sf_dir):
        rn = _rn(spark, sf_dir, name)
        got = [B.edge_bound(rn), B.star_bound(rn), B.joint_bound(rn), B.star_program(rn, "milp"), B.star_program(rn, "enumerate")]
        kinds = ["edge", "star", "joint", "star_program_milp", "star_program_enumerate"]
        return spark.createDataFrame([(k, round(b.log10, 6)) for k, b in zip(kinds, got, strict=True)], "kind string, log10 double")

    return query


for _p in ("triangle", "local_supply", "diamond", "coupled", "unfolded_geo", "order_star"):
    register(f"bounds_{_p}", _bound_rows(_p))
register("bag_bound_diamond", lambda s, d: s.createDataFrame([("bag", B.bag_bound(_rn(s, d, "diamond"), [("order_1", "part_1", "supplier_1"), ("order_1", "customer_1", "nation_1", "supplier_1")]).log10)], "kind string, log10 double"))


def _edge_bound_triangle(spark, sf_dir):
    return spark.createDataFrame([(round(B.edge_bound(_rn(spark, sf_dir, "triangle")).log10, 6),)], "log10 double")


_r = catalog.oracle_relations("retail")
register("edge_bound_triangle", _edge_bound_triangle, f"select round(0.5 * (log10((select count(*) from ({_r['order_part']}))) + log10((select count(*) from ({_r['order_supp']}))) + log10((select count(*) from ({_r['part_supp']})))), 6) as log10")
register("core_order_triangle", lambda s, d: core_order(_rn(s, d, "triangle")).groupBy("role", "core").agg(F.count("*").alias("n")))


# ---- similarity and cohesion ----

# brands are alike by the types, by the sizes, or by both at once of their parts
ALIKE = {"topic": ("ptype_1",), "venue": ("psize_1",), "coupled": ("ptype_1", "psize_1")}


def _alike(spark, sf_dir):
    net, rel, out = catalog.load(spark, sf_dir, "retail", {"part_brand", "part_type", "part_size"}), {"ptype_1": "part_type", "psize_1": "part_size"}, []
    for name, middle in ALIKE.items():
        p = RolePattern.from_edges([e for i in (1, 2) for e in (("part_brand", f"part_{i}", f"brand_{i}"), *((rel[m], f"part_{i}", m) for m in middle))])
        counts = meet_counts(expand(net, p), list(middle), ["brand_1", "brand_2"], "ordered")
        scored = score_pairs(counts.withColumnsRenamed({"brand_1": "x", "brand_2": "y"}))
        out.append(scored.where("x < y").select(F.lit(name).alias("pattern"), "x", "y", F.round("score", 6).alias("score")))
    return reduce(DataFrame.union, out)


def _alike_sql() -> str:
    col, out = {"ptype_1": "p_type", "psize_1": "p_size"}, []
    for name, middle in ALIKE.items():
        cols = ", ".join(col[m] for m in middle)
        on = " and ".join(f"a.{col[m]} = b.{col[m]}" for m in middle)
        out.append(f"select * from (with h as (select p_brand as v, {cols}, count(*) as n from part group by all), c as (select a.v as x, b.v as y, sum(a.n * b.n) as n from h a join h b on {on} group by 1, 2) select '{name}' as pattern, c.x, c.y, cast(round(2.0 * c.n / (p.n + q.n), 6) as double) as score from c join c p on p.x = c.x and p.y = c.x join c q on q.x = c.y and q.y = c.y where c.x < c.y)")
    return " union all ".join(out)


register("similarity_toy", _alike, _alike_sql())


def _score(df: DataFrame) -> DataFrame:
    return df.select("x", "y", "n_xx", "n_xy", "n_yy", F.round("score", 6).alias("score"))


def _score_sql(name: str) -> str:
    inner = _sql(name, "customer_1 as x, customer_2 as y, count(*) as n", "group by customer_1, customer_2")
    return f"with c as materialized ({inner}) select c.x, c.y, coalesce(a.n, 0) as n_xx, c.n as n_xy, coalesce(b.n, 0) as n_yy, case when coalesce(a.n, 0) + coalesce(b.n, 0) = 0 then 0.0 else round(2.0 * c.n / (coalesce(a.n, 0) + coalesce(b.n, 0)), 6) end as score from c left join c a on a.x = c.x and a.y = c.x left join c b on b.x = c.y and b.y = c.y"


register("similarity_coupled", lambda s, d: _score(score_pairs(_coupled_counts(s, d, "edge_guard"))), _score_sql("coupled"))
register("similarity_topic", lambda s, d: _score(with_score(half_pairs(_rn(s, d, "shared_part"), ("customer_1", "customer_2"), "part_1"))), _score_sql("shared_part"))
register("similarity_venue_top", lambda s, d: rel.top_partners(_score(with_score(half_pairs(_rn(s, d, "shared_supp"), ("customer_1", "customer_2"), "supplier_1", top=3))), 3).select("x", "y", "n_xy", "score", F.col("rank").cast("long").alias("rank")),
         f"with s as ({_score_sql('shared_supp')}), r as (select x, y, n_xy, score, row_number() over (partition by x order by score desc, y) as rank from s where x <> y) select * from r where rank <= 3")
register("topk_similar_customers", lambda s, d: rel.top_partners(_score(score_pairs(_coupled_counts(s, d, "ordered"))), 5).select("x", "y", "n_xy", "score", F.col("rank").cast("long").alias("rank")),
         f"with s as ({_score_sql('coupled')}), r as (select x, y, n_xy, score, row_number() over (partition by x order by score desc, y) as rank from s where x <> y) select * from r where rank <= 5")


def _hetesim(spark, sf_dir):
    net = catalog.load(spark, sf_dir, "retail", {"order_customer", "order_part", "part_brand"})
    p = RolePattern.from_edges([("order_customer", "order_1", "customer_1"), ("order_part", "order_1", "part_1"), ("part_brand", "part_1", "brand_1")])
    return hetesim(net, RolePattern(p.edges, ("customer_1", "order_1", "part_1", "brand_1"))).select(F.col("x").alias("customer"), F.col("y").alias("brand"), F.round("score", 6).alias("score"))


register("hetesim_customer_brand", _hetesim, f"""with oc as ({_r['order_customer']}), op as ({_r['order_part']}), pb as ({_r['part_brand']}),
p1 as (select c.dst as x, c.src as o, 1.0 / (select count(*) from oc z where z.dst = c.dst) as p from oc c), dp as (select src, count(*) as d from op group by src),
p as (select p1.x, op.src as u, op.dst as v, sum(p1.p / dp.d) as p from p1 join op on op.src = p1.o join dp on dp.src = op.src group by 1, 2, 3),
q1 as (select b.dst as y, b.src as part, 1.0 / (select count(*) from pb z where z.dst = b.dst) as q from pb b), dq as (select dst, count(*) as d from op group by dst),
q as (select q1.y, op.src as u, op.dst as v, sum(q1.q / dq.d) as q from q1 join op on op.dst = q1.part join dq on dq.dst = op.dst group by 1, 2, 3),
np as (select x, sqrt(sum(p * p)) as n from p group by x), nq as (select y, sqrt(sum(q * q)) as n from q group by y)
select p.x as customer, q.y as brand, round(sum(p.p * q.q) / (max(np.n) * max(nq.n)), 6) as score from p join q on p.u = q.u and p.v = q.v join np on np.x = p.x join nq on nq.y = q.y group by p.x, q.y""")  # fmt: skip


def _densest(spark, sf_dir):
    from .dense import densest

    best, history = densest(run(_rn(spark, sf_dir, "local_supply", "retail_slice"), "ordered", workload.ORDERS["local_supply"]), ["customer_1", "supplier_1"])
    return best


def _case(spark, sf_dir):
    from .dense import case_study

    names = {"shared_part": ("customer_1", "customer_2"), "shared_supp": ("customer_1", "customer_2"), "coupled": ("customer_1", "customer_2")}
    net = catalog.load(spark, sf_dir, "retail_slice", {"order_customer", "order_part", "order_supp"})
    return case_study(net, {n: (workload.pattern(n), *e) for n, e in names.items()}, workload.ORDERS)


register("densest_slice_local_supply", _densest)
register("case_study_slice", _case)


# ---- samples, cliques, pools ----


def _sample(tenths):
    def query(spark, sf_dir):
        return run(expand(_net(spark, sf_dir, "triangle").sample(tenths), workload.pattern("triangle")), "edge_guard")

    return query


for _k in (2, 4, 6, 8):
    register(f"sample_triangle_{_k}0", _sample(_k), _sql("triangle", None, f"where order_1 % 10 < {_k} and part_1 % 10 < {_k} and supplier_1 % 10 < {_k}"))


def _clique(k, least=24):
    def query(spark, sf_dir):
        net = catalog.load(spark, sf_dir, "retail", {"order_supp"})
        cn, p = catalog.clique_network(checkpointed(catalog.shared_order_suppliers(net, least)), k)
        return run(expand(cn, p), "edge_guard")

    return query


register("clique3_suppliers", _clique(3), f"with os as ({_r['order_supp']}), e as (select a.dst as x, b.dst as y from os a join os b on a.src = b.src and a.dst <> b.dst group by a.dst, b.dst having count(*) >= 24) select a.x as copy1_1, a.y as copy2_1, b.y as copy3_1 from e a join e b on a.y = b.x join e c on c.x = a.x and c.y = b.y")


_e24 = f"with os as ({_r['order_supp']}), e as materialized (select a.dst as x, b.dst as y from os a join os b on a.src = b.src and a.dst <> b.dst group by a.dst, b.dst having count(*) >= 24)"
register("clique4_suppliers", _clique(4), f"{_e24} select a.x as copy1_1, a.y as copy2_1, b.y as copy3_1, f.y as copy4_1 from e a join e b on a.y = b.x join e c on c.x = a.x and c.y = b.y join e f on f.x = a.x join e g on g.x = a.y and g.y = f.y join e h on h.x = b.y and h.y = f.y")


def _pool(spark, sf_dir):
    from .sources.pool import register as register_pool

    register_pool(spark)
    return _with_sizes(spark, sf_dir, "retail", spark.read.format("pattern_pool").options(network="retail", n=20, roles=5, seed=3).load(), F.col("relation"))


def _with_sizes(spark, sf_dir, network, rows, relation):
    """Rows about relations with the number of edges that the tables hold for each."""
    net = catalog.load(spark, sf_dir, network)
    sizes = reduce(DataFrame.union, [net.edges(n).agg(F.count("*").alias("n_edges")).select(F.lit(n).alias("__of"), "n_edges") for n in net.relations])
    return rows.join(sizes, F.regexp_replace(relation, "~$", "") == F.col("__of")).drop("__of")


def _with_sizes_sql(network: str, columns: str, rows: list[tuple]) -> str:
    said = ", ".join("(" + ", ".join(f"'{x}'" if isinstance(x, str) else str(x).lower() for x in r) + ")" for r in rows)
    sizes = " union all ".join(f"select '{n}' as sized, count(*) as n_edges from ({q})" for n, q in catalog.oracle_relations(network).items())
    return f"select t.*, n_edges from (values {said}) t({columns}) join ({sizes}) z on z.sized = rtrim(relation, '~')"


def _pool_said() -> str:
    pool = workload.random_patterns(catalog.schema_of(catalog.NETWORKS["retail"]).with_reverses(), 20, 5, 3)
    rows = [(i, e.occ, e.relation, e.a, e.b, p.metrics()["size"], p.metrics()["diameter"], float(p.metrics()["density"])) for i, p in enumerate(pool) for e in p.edges]
    text = _with_sizes_sql("retail", "pattern_id, occ, relation, role_a, role_b, size, diameter, density", rows)
    return text.replace("select t.*,", "select t.* replace (cast(density as double) as density),", 1)


register("pool_retail", _pool, _pool_said())


def _pool_patterns(n: int = 20, roles: int = 4, seed: int = 11) -> list[RolePattern]:
    return [p for p in workload.random_patterns(catalog.schema_of(catalog.NETWORKS["retail"]).with_reverses(), n, roles, seed) if p.acyclic() and len(p.pairs()) == len(p.edges)]


def _pool_matches(spark, sf_dir):
    """Matches of a pool of random patterns, counted without enumeration."""
    rows = []
    for i, p in enumerate(_pool_patterns()):
        net = catalog.load(spark, sf_dir, "retail", {e.relation for e in p.edges})
        rows.append(count_acyclic(expand(net, p)).select(F.lit(i).cast("long").alias("pattern_id"), F.lit(len(p.roles)).cast("long").alias("size"), "n_matches"))
    return reduce(DataFrame.union, rows)


register("pool_matches", _pool_matches, " union all ".join(f"select cast({i} as bigint) as pattern_id, cast({len(p.roles)} as bigint) as size, n_matches from ({acyclic_count_sql(p, catalog.oracle_relations('retail'))})" for i, p in enumerate(_pool_patterns())))


def _chains(spark, sf_dir):
    """Matches of chains of 2 to 9 edges, by sums; where a number is beyond a bigint, as the SQL then fails, all are decimal(38,0)."""
    net = catalog.load(spark, sf_dir, "retail")
    counts = checkpointed(reduce(DataFrame.union, [count_acyclic(expand(net, workload.chain_of(k)), "decimal(38,0)").select(F.lit(k).cast("long").alias("edges"), "n_matches") for k in range(2, 10)]))
    most = counts.agg(F.max("n_matches")).first()[0]
    return counts.withColumn("n_matches", F.col("n_matches").cast("bigint")) if most < 1 << 63 else counts


register("chain_length_counts", _chains, " union all ".join(f"select cast({k} as bigint) as edges, n_matches from ({acyclic_count_sql(workload.chain_of(k), catalog.oracle_relations('retail'))})" for k in range(2, 10)))


def _chain_searches(spark, sf_dir):
    """The same chains, up to four edges, enumerated by two methods."""
    net, rows = catalog.load(spark, sf_dir, "retail"), []
    for k in (2, 3, 4):
        rn = expand(net, workload.chain_of(k))
        rows += [run(rn, m).agg(F.count("*").alias("n_matches")).select(F.lit(k).cast("long").alias("edges"), F.lit(m).alias("method"), "n_matches") for m in ("chain", "star_guard")]
    return reduce(DataFrame.union, rows)


register("chain_length_searches", _chain_searches, " union all ".join(f"select cast({k} as bigint) as edges, '{m}' as method, n_matches from ({acyclic_count_sql(workload.chain_of(k), catalog.oracle_relations('retail'))})" for k in (2, 3, 4) for m in ("chain", "star_guard")))


def _rich(spark, sf_dir):
    net = catalog.load(spark, sf_dir, "retail", {"order_part", "order_customer"})
    key = _read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("src"), F.concat_ws("/", "o_orderpriority", "o_orderstatus", F.date_format("o_orderdate", "MM")).alias("part"))
    wide = catalog.rich(net, "order_part", key)
    return wide.schema.to_df(spark).where("not reversed").agg(F.count("*").alias("n_relations"))


register("rich_schema", _rich, "select count(distinct o_orderpriority || '/' || o_orderstatus || '/' || strftime(o_orderdate, '%m')) + 1 as n_relations from orders join lineitem on l_orderkey = o_orderkey")
register("net_stats", lambda s, d: catalog.load(s, d).stats(), "with e as (" + " union all ".join(f"select '{a}' as ta, cast(src as varchar) as a, '{b}' as tb, cast(dst as varchar) as b from ({q})" for a, b, q, _ in catalog.RETAIL.values()) + f"), v as (select ta as t, a as v from e union all select tb, b from e), g as (select t, v, count(*) as d from v group by t, v) select cast({len({t for a, b, *_ in catalog.RETAIL.values() for t in (a, b)})} as bigint) as n_types, cast({len(catalog.RETAIL)} as bigint) as n_relations, count(*) as n_vertices, (select count(*) from e) as n_edges, max(d) as max_degree from g")
register("degree_histogram", lambda s, d: catalog.load(s, d, only={"order_part"}).degrees().groupBy("vtype", "degree").agg(F.count("*").alias("n")),
         f"with e as ({_r['order_part']}), g as (select 'order' as vtype, count(*) as degree from e group by src union all select 'part', count(*) from e group by dst) select vtype, degree, count(*) as n from g group by vtype, degree")


def _schema_rows(spark, sf_dir):
    return _with_sizes(spark, sf_dir, "activity", catalog.load(spark, sf_dir, "activity").schema.to_df(spark), F.col("relation"))


register("schema_activity", _schema_rows, _with_sizes_sql("activity", "relation, src, dst, reversed", [(r.name, r.src, r.dst, r.reverse_of is not None) for r in catalog.schema_of(catalog.ACTIVITY).with_reverses().relations]))
register("web_hosts", lambda s, d: catalog.web(s, d).edges("page_host").groupBy("dst").agg(F.count("*").alias("n")).select(F.col("dst").alias("host"), "n"), "select regexp_extract(url, '^[a-z]+://([^/?#:]*)', 1) as host, count(*) as n from pages group by 1")
register("vec_near_labels", lambda s, d: (lambda n: n.edges("vec_near").join(n.edges("vec_label").withColumnRenamed("dst", "label"), "src").groupBy("label").agg(F.count("*").alias("n")))(catalog.vector(s, d)), "select cast(label as bigint) as label, count(*) * 3 as n from embeddings group by label")
register("doc_bench_edges", lambda s, d: catalog.doc_bench(s, d), "select distinct doc_id as src, item_id as dst from documents join benchmark on contains(documents.text, benchmark.text)")
register("conv_speakers", lambda s, d: catalog.load(s, d, "talk").edges("conv_speaker").groupBy("dst").agg(F.count("*").alias("n")).select(F.col("dst").alias("speaker"), "n"), "select role as speaker, count(distinct conv_id) as n from conversations group by role")


# ---- operators around matches ----


def _geo(spark, sf_dir):
    m = run(_rn(spark, sf_dir, "unfolded_geo"), "ordered", workload.ORDERS["unfolded_geo"])
    return m.rollup("region_1", "nation_2").agg(F.count("*").alias("n"))


register("ops_rollup_geo", _geo, _sql("unfolded_geo", "region_1, nation_2, count(*) as n", "group by rollup (region_1, nation_2)"))
register("ops_cube_geo", lambda s, d: run(_rn(s, d, "unfolded_geo"), "ordered", workload.ORDERS["unfolded_geo"]).cube("nation_1", "nation_2").agg(F.count("*").alias("n")), _sql("unfolded_geo", "nation_1, nation_2, count(*) as n", "group by cube (nation_1, nation_2)"))
register("ops_except_patterns", lambda s, d: run(_rn(s, d, "triangle"), "joined").select("order_1", "supplier_1").exceptAll(run(_rn(s, d, "diamond"), "joined", workload.ORDERS["diamond"]).select("order_1", "supplier_1")),
         f"select order_1, supplier_1 from ({_sql('triangle', 'order_1, supplier_1')}) except all select order_1, supplier_1 from ({_sql('diamond', 'order_1, supplier_1')})")
register("ops_intersect_methods", lambda s, d: run(_rn(s, d, "local_supply"), "ordered", workload.ORDERS["local_supply"]).intersect(run(_rn(s, d, "local_supply"), "leapfrog", workload.ORDERS["local_supply"])), _sql("local_supply"))
register("ops_semi", lambda s, d: _read(s, d, "customer").select("c_custkey").join(run(_rn(s, d, "local_supply"), "ordered", workload.ORDERS["local_supply"]).select(F.col("customer_1").alias("c_custkey")), "c_custkey", "left_semi"), f"select c_custkey from customer where c_custkey in (select customer_1 from ({_sql('local_supply', 'customer_1')}))")
register("ops_anti", lambda s, d: _read(s, d, "customer").select("c_custkey").join(run(_rn(s, d, "local_supply"), "ordered", workload.ORDERS["local_supply"]).select(F.col("customer_1").alias("c_custkey")), "c_custkey", "left_anti"), f"select c_custkey from customer where c_custkey not in (select customer_1 from ({_sql('local_supply', 'customer_1')}))")


def _asof_whole(spark, sf_dir):
    looks = _read(spark, sf_dir, "events").select("event_id", F.col("user_id").alias("k"), "ts")
    facts = _read(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts2"), F.col("o_orderkey").alias("order_id"))
    return rel.asof_last(looks, facts, "k", "ts", "ts2", ["order_id"]).select("event_id", "k", "order_id")


register("ops_asof_event_order", _asof_whole, "select e.event_id, e.user_id as k, (select o.o_orderkey from orders o where o.o_custkey = e.user_id and o.o_orderdate <= e.ts order by o.o_orderdate desc, o.o_orderkey desc limit 1) as order_id from events e")


def _interval(spark, sf_dir):
    ev = _read(spark, sf_dir, "events")
    spans = _read(spark, sf_dir, "region").select(F.col("r_regionkey").cast("long").alias("span"), (F.col("r_regionkey") * 30.0).alias("lo"), (F.col("r_regionkey") * 30.0 + 45.0).alias("hi"))
    return rel.interval_join(ev.select("value"), spans, "value", "lo", "hi", 16.0).groupBy("span").agg(F.count("*").alias("n"))


register("ops_interval_values", _interval, "select cast(r_regionkey as bigint) as span, count(*) as n from region join events on value >= r_regionkey * 30.0 and value < r_regionkey * 30.0 + 45.0 group by r_regionkey")


def _sessions(spark, sf_dir):
    from .streaming.upkeep import sessions

    return sessions(_read(spark, sf_dir, "events")).groupBy("user_id").agg(F.count("*").alias("n_sessions"), F.max("n_events").alias("longest"))


register("ops_session_events", _sessions, "with g as (select user_id, ts, case when ts < lag(ts) over (partition by user_id order by ts) + interval 30 minute then 0 else 1 end as new from events), s as (select user_id, sum(new) over (partition by user_id order by ts rows unbounded preceding) as sid from g), c as (select user_id, sid, count(*) as n from s group by user_id, sid) select user_id, count(*) as n_sessions, max(n) as longest from c group by user_id")
register("ops_json_props", lambda s, d: _read(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n")), "select cast(json_extract_string(props, '$.k') as bigint) as k, count(*) as n from events group by 1")
register("ops_page_hosts", lambda s, d: _read(s, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")), "select page_id, regexp_extract(url, '^[a-z]+://([^/?#:]*)', 1) as host from pages")
register("ops_grouping_sets", lambda s, d: _grouping(s, d), "select c_mktsegment, c_nationkey, count(*) as n from customer group by grouping sets ((c_mktsegment), (c_nationkey), ())")


def _grouping(spark, sf_dir):
    _read(spark, sf_dir, "customer").createOrReplaceTempView("grouping_customer")
    return spark.sql("select c_mktsegment, c_nationkey, count(*) as n from grouping_customer group by grouping sets ((c_mktsegment), (c_nationkey), ())")


def _running(spark, sf_dir):
    from pyspark.sql import Window as W

    by = _read(spark, sf_dir, "orders").groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("n"))
    return by.select("month", "n", F.sum("n").over(W.orderBy("month").rowsBetween(W.unboundedPreceding, 0)).alias("running"), F.lag("n").over(W.orderBy("month")).alias("before"), F.ntile(4).over(W.orderBy("n", "month")).cast("long").alias("quarter"))


register("ops_running_orders", _running, "with m as (select strftime(o_orderdate, '%Y-%m') as month, count(*) as n from orders group by 1) select month, n, cast(sum(n) over (order by month rows unbounded preceding) as bigint) as running, lag(n) over (order by month) as before, ntile(4) over (order by n, month) as quarter from m")
register("ops_degree_rank", lambda s, d: _degree_rank(s, d), f"with g as (select dst as supplier, count(*) as d from ({_r['order_supp']}) group by dst) select supplier, d, rank() over (order by d desc) as r, dense_rank() over (order by d desc) as dr from g")


def _degree_rank(spark, sf_dir):
    from pyspark.sql import Window as W

    g = catalog.load(spark, sf_dir, only={"order_supp"}).edges("order_supp").groupBy(F.col("dst").alias("supplier")).agg(F.count("*").alias("d"))
    w = W.orderBy(F.col("d").desc())
    return g.select("supplier", "d", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"))


register("ops_components", lambda s, d: rel.connected_components(catalog.shared_order_suppliers(catalog.load(s, d, only={"order_supp"}), 24).select(F.col("x").alias("src"), F.col("y").alias("dst"))))


UDTF_PARTS = 16  # parts of a nation's customers, each searched by itself with all its suppliers


def _udtf(spark, sf_dir):
    from .functions.udf import register as register_udf

    register_udf(spark)
    net = catalog.load(spark, sf_dir, "retail", {"cust_nation", "supp_nation"})
    part = {"cust_nation": F.pmod(F.xxhash64("src"), F.lit(UDTF_PARTS)).cast("int"), "supp_nation": F.explode(F.sequence(F.lit(0), F.lit(UDTF_PARTS - 1)))}
    rows = [net.edges(n).select(F.lit(n).alias("relation"), F.col("src").cast("string").alias("a"), F.col("dst").cast("string").alias("b"), x.alias("part")) for n, x in part.items()]
    checkpointed(reduce(DataFrame.union, rows)).createOrReplaceTempView("udtf_edges")
    return spark.sql("select bindings['c_1'] as c, bindings['s_1'] as s from schema_matches('cust_nation[c_1,n_1]; supp_nation[s_1,n_1]', table(select * from udtf_edges) partition by (b, part))")


register("udtf_same_nation", _udtf, "select cast(c_custkey as varchar) as c, cast(s_suppkey as varchar) as s from customer join supplier on c_nationkey = s_nationkey")
register("windowed_edges_batch", lambda s, d: _windows(s, d), "select cast(cast(ts as date) as varchar) as day, user_id, event_type, count(*) as mult from events group by 1, 2, 3")


def _windows(spark, sf_dir):
    from .streaming.upkeep import windowed_edges

    return windowed_edges(_read(spark, sf_dir, "events")).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "user_id", "event_type", "mult")


def _delta(spark, sf_dir):
    """Matches that the second half of the lines adds, from deltas alone."""
    from .streaming.upkeep import delta_matches

    line = _read(spark, sf_dir, "lineitem")
    p = workload.pattern("triangle")
    cols = {"order_part": ("l_orderkey", "l_partkey"), "part_supp": ("l_partkey", "l_suppkey"), "order_supp": ("l_orderkey", "l_suppkey")}
    old, new = {}, {}
    for r, (a, b) in cols.items():
        old[r] = checkpointed(line.where("l_orderkey % 2 = 0").select(F.col(a).alias("src"), F.col(b).alias("dst")).distinct())
        new[r] = checkpointed(line.where("l_orderkey % 2 = 1").select(F.col(a).alias("src"), F.col(b).alias("dst")).distinct().join(old[r], ["src", "dst"], "left_anti"))
    return delta_matches(p, old, new)


_half_rel = {n: q + " where l_orderkey % 2 = 0" for n, q in _r.items() if "from lineitem" in q}
register("delta_triangle", _delta, f"select * from ({_sql('triangle')}) except select * from ({match_sql(workload.pattern('triangle'), _r | _half_rel)})")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["star_guard_triangle"](spark, sf_dir)


