"""The relational operators around the methods, each on a given table with its SQL twin.

Where one text means the same in both engines it is stated once.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ordermine.functions import orders as O
from ordermine.functions.orders import parsed, shown
from ordermine.functions.udf import om_lis
from ordermine.functions.udf import register as register_functions
from ordermine.operators import strict
from ordermine.plans.workloads import _base_sql, _cells_sql, _shown_sql, mined, ranked_matrix
from ordermine.sources import files, matrices
from ordermine.storage import TABLES, load

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _both(name: str, text: str, other: str | None = None) -> None:
    """A query stated as SQL; ``other`` is DuckDB's text if it differs."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        files.register(spark, sf_dir, [t for t in TABLES if re.search(rf"\b{t}\b", text)])
        return spark.sql(text)

    QUERIES[name], SQL[name] = run, other or text


def _query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _money(c: str) -> Column:
    return F.col(c).cast("decimal(18,2)")


# --- matrices: sources, projections, predicates --------------------------------------------------

for _name in ("supp_month", "supp_year", "user_type", "cust_prio", "part_year", "brand_month", "user_hour", "conv_turn", "doc_shape", "page_tags", "bench_chars", "emb8", "emb18"):

    _digits = 9 if _name == "user_type" else 4  # means of a few values can lie halfway between two numbers of four digits

    @_query(f"matrix_cells__{_name}", f"select object_id, a::int attr_idx, round(v::double, {_digits}) \"value\" from ({_cells_sql(_name)}) where v is not null")
    def cells(spark, sf_dir, name=_name, digits=_digits):
        rows = matrices.matrix(spark, sf_dir, name, "long")
        return rows.select("object_id", "attr_idx", F.round(F.col("value").cast("double"), digits).alias("value"))


_WIDE = f"select object_id, {', '.join(f'max(case when a = {k} then v end)::double v{k}' for k in range(7))} from ({_cells_sql('supp_year')}) group by 1"


@_query("matrix_wide_pivot__supp_year", _WIDE)
def pivoted(spark, sf_dir):
    cells = matrices.matrix(spark, sf_dir, "supp_year", "long")
    return matrices.pivoted(cells, 7).select("object_id", *(F.get("vals", F.lit(k)).cast("double").alias(f"v{k}") for k in range(7)))


@_query("project__supp_year", f"select object_id, max(case when a = 6 then v end)::double x, max(case when a = 0 then v end)::double y from ({_cells_sql('supp_year')}) group by 1")
def projected(spark, sf_dir):
    m = matrices.project(matrices.matrix(spark, sf_dir, "supp_year"), [6, 0])
    return m.select("object_id", F.get("vals", F.lit(0)).cast("double").alias("x"), F.get("vals", F.lit(1)).cast("double").alias("y"))


@_query("objects_of__supp_year", f"select distinct object_id from ({_cells_sql('supp_year')}) join supplier on s_suppkey = object_id where s_acctbal > 5000")
def chosen_objects(spark, sf_dir):
    ids = load(spark, sf_dir, "supplier").where("s_acctbal > 5000").select(F.col("s_suppkey").alias("object_id"))
    return matrices.objects(matrices.matrix(spark, sf_dir, "supp_year"), ids).select("object_id")


@_query("less__supp_year", f"select x.object_id from ({_cells_sql('supp_year')}) x join ({_cells_sql('supp_year')}) y using (object_id) where x.a = 1 and y.a = 4 and x.v < y.v")
def less(spark, sf_dir):
    m = ranked_matrix(spark, sf_dir, "supp_year")
    return m.where(F.get("ranks", F.lit(1)) < F.get("ranks", F.lit(4))).select("object_id")


@_query("sample__cust_prio", f"select distinct object_id from ({_cells_sql('cust_prio')}) where (object_id * 2654435761 + 7) % 1000003 < 250000")
def sampled(spark, sf_dir):
    return matrices.sample(matrices.matrix(spark, sf_dir, "cust_prio"), 0.25000000001, 7).select("object_id")


@_query("quality_report__part_year", f"""
with c as ({_cells_sql("part_year")}), o as (select distinct object_id from c), g as (select object_id, unnest(range(7)) a from o)
select a::int attr_idx, count(*)::bigint cells, count(*) filter (where v is null)::bigint nulls, 0::bigint nans from g left join c using (object_id, a) group by a
union all
select -1, count(*), count(*) filter (where n < 7), count(*) filter (where d < n) from (select object_id, count(*) n, count(distinct v) d from c group by 1)""")  # fmt: skip
def report(spark, sf_dir):
    return matrices.quality_report(matrices.matrix(spark, sf_dir, "part_year"))


@_query("where_order__supp_year", f"{_base_sql('supp_year')} select seq, {_shown_sql('supp_year')} ord from c where list_contains(ord, 2) and ord[1] = 0")
def where_order(spark, sf_dir):
    c = mined(spark, sf_dir, "supp_year").clusters.where(F.array_contains("ord", 2) & (F.get("ord", F.lit(0)) == 0))
    return c.select("seq", shown(F.col("ord"), list(matrices.YEARS)).alias("ord"))


_both(
    "predicates__orders",
    "select o_orderkey, case when o_totalprice between 1000 and 50000 then 'low' when o_orderpriority in ('1-URGENT', '2-HIGH') then 'urgent' else 'other' end kind, "
    "coalesce(nullif(o_orderstatus, 'O'), 'open') status from orders where o_orderpriority like '%-%' and o_orderstatus is not distinct from o_orderstatus",
)
_both("casts__customer", "select c_custkey, cast(cast(c_acctbal as decimal(12,1)) as double) acctbal, cast(c_custkey as varchar(20)) key_text, try_cast(c_mktsegment as int) none from customer")

# --- joins -------------------------------------------------------------------------------------------


@_query("join_broadcast__nation", "select s_suppkey, n_name, r_name from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def join_broadcast(spark, sf_dir):
    s, n, r = (load(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    n = n.join(F.broadcast(r), n.n_regionkey == r.r_regionkey)
    return s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).select("s_suppkey", "n_name", "r_name")


for _hint in ("shuffle_hash", "merge"):

    @_query(f"join_{_hint}__orders", "select c_custkey, count(o_orderkey)::bigint n, sum(o_totalprice::decimal(18,2))::double total from customer join orders on c_custkey = o_custkey group by 1")
    def join_hinted(spark, sf_dir, hint=_hint):
        c, o = load(spark, sf_dir, "customer"), load(spark, sf_dir, "orders")
        j = c.join(o.hint(hint), c.c_custkey == o.o_custkey)
        return j.groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"), F.sum(_money("o_totalprice")).cast("double").alias("total"))


_both("join_self_theta__supplier", "select a.s_suppkey x, b.s_suppkey y from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey and a.s_acctbal < b.s_acctbal")
_both("join_nested_loop__region", "select n_name, r_name from nation join region on n_regionkey < r_regionkey")
_both("join_semi__customer", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 100000)")
_both("join_anti__customer", "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey and o_orderstatus = 'F')")
_both("join_full_outer__labels", "select d.doc_id doc, l.doc_id label, d.lang lang, l.quality quality from (select * from documents where doc_id % 3 = 0) d full outer join (select * from labels where doc_id % 2 = 0) l on d.doc_id = l.doc_id")
_both("join_null_safe__labels", "select a.doc_id x, b.doc_id y from (select doc_id, nullif(quality, 0) q from labels where doc_id < 60) a join (select doc_id, nullif(quality, 0) q from labels where doc_id < 60) b on a.q is not distinct from b.q and a.doc_id < b.doc_id")
_both("join_full_outer_whole__labels", "select d.doc_id doc, l.doc_id label, d.lang lang, l.quality quality from documents d full outer join labels l on d.doc_id = l.doc_id")
_both("join_null_safe_whole__labels", "select a.q q, a.n n_quality, b.n n_toxic from (select nullif(quality, 0) q, count(*) n from labels group by 1) a join (select nullif(toxic, 0) q, count(*) n from labels group by 1) b on a.q is not distinct from b.q")
_both(
    "join_lateral__orders",
    "select seq, b from (select o_orderkey seq, cast(substring(o_orderpriority, 1, 1) as int) n from orders) t, lateral (select explode(sequence(1, n)) b)",
    "select seq, unnest(range(1, n + 1))::int b from (select o_orderkey seq, substring(o_orderpriority, 1, 1)::int n from orders)",
)


@_query("join_range__events", "select event_id, e lo from events join (select unnest(range(0, 200, 20)) e) on value >= e and value < e + 20")
def join_range(spark, sf_dir):
    edges = spark.range(0, 200, 20).select(F.col("id").alias("lo"), F.floor(F.col("id") / 20).alias("bin"))
    e = load(spark, sf_dir, "events").select("event_id", "value", F.floor(F.col("value") / 20).alias("bin"))
    return e.join(F.broadcast(edges), "bin").where((F.col("value") >= F.col("lo")) & (F.col("value") < F.col("lo") + 20)).select("event_id", "lo")


@_query("join_asof__events", """
select e.event_id, (select max(p.event_id) from events p where p.user_id = e.user_id and p.event_type = 'purchase' and p.ts <= e.ts) last_purchase
from events e where e.event_type = 'error'""")  # fmt: skip
def join_asof(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    bought = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("last_purchase", bought).where("event_type = 'error'").select("event_id", "last_purchase")


@_query("join_interval__lineitem", """
select l_orderkey, l_partkey, strftime(l_shipdate, '%Y-%m-%d') shipped, count(o_orderkey)::bigint n from lineitem
join orders on o_orderdate >= l_shipdate and o_orderdate < l_shipdate + interval 2 day and o_custkey % 97 = l_suppkey % 97 where l_orderkey % 50 = 0 group by 1, 2, 3""")  # fmt: skip
def join_interval(spark, sf_dir):
    day = lambda c: F.unix_date(F.to_date(c))
    l = load(spark, sf_dir, "lineitem").where("l_orderkey % 50 = 0").select("l_orderkey", "l_partkey", "l_shipdate", (F.col("l_suppkey") % 97).alias("k"))
    l = l.withColumn("day", F.explode(F.array(*(day("l_shipdate") + i for i in range(3)))))
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate", (F.col("o_custkey") % 97).alias("k"), day("o_orderdate").alias("day"))
    near = (F.col("o_orderdate") >= F.col("l_shipdate")) & (F.col("o_orderdate") < F.col("l_shipdate") + F.expr("INTERVAL 2 DAY"))
    return l.join(o, ["k", "day"]).where(near).groupBy("l_orderkey", "l_partkey", F.date_format("l_shipdate", "yyyy-MM-dd").alias("shipped")).agg(F.count("o_orderkey").alias("n"))


@_query("join_interval_whole__lineitem", """
select l_orderkey, l_partkey, strftime(l_shipdate, '%Y-%m-%d') shipped, sum(n)::bigint n from lineitem
join (select o_orderdate, count(*) n from orders group by 1) on o_orderdate >= l_shipdate and o_orderdate < l_shipdate + interval 2 day group by 1, 2, 3""")  # fmt: skip
def join_interval_whole(spark, sf_dir):
    """All line items and orders: orders are counted by date before the join."""
    day = lambda c: F.unix_date(F.to_date(c))
    l = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_shipdate")
    l = l.withColumn("day", F.explode(F.array(*(day("l_shipdate") + i for i in range(3)))))
    o = load(spark, sf_dir, "orders").groupBy("o_orderdate").agg(F.count("*").alias("n")).withColumn("day", day("o_orderdate"))
    near = (F.col("o_orderdate") >= F.col("l_shipdate")) & (F.col("o_orderdate") < F.col("l_shipdate") + F.expr("INTERVAL 2 DAY"))
    return l.join(o, "day").where(near).groupBy("l_orderkey", "l_partkey", F.date_format("l_shipdate", "yyyy-MM-dd").alias("shipped")).agg(F.sum("n").alias("n"))


@_query("join_star__lineitem", """
select r_name, p_brand, sum(l_extendedprice::decimal(18,2))::double total from lineitem join part on l_partkey = p_partkey
join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1, 2""")  # fmt: skip
def join_star(spark, sf_dir):
    t = lambda n: load(spark, sf_dir, n)
    whole = t("lineitem").select("l_partkey", "l_suppkey", "l_extendedprice").join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    whole = whole.join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    whole = whole.join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return whole.groupBy("r_name", "p_brand").agg(F.sum(_money("l_extendedprice")).cast("double").alias("total"))


@_query("join_salted__lineitem", "select l_suppkey, count(*)::bigint n from lineitem join supplier on l_suppkey = s_suppkey where s_acctbal > 0 group by 1")
def join_salted(spark, sf_dir):
    """Skewed keys are dealt over salts; the small side is repeated for each salt, and counts are added up afterwards."""
    salts = 8
    l = load(spark, sf_dir, "lineitem").select("l_suppkey", F.pmod(F.xxhash64("l_orderkey", "l_partkey"), F.lit(salts)).alias("salt"))
    s = load(spark, sf_dir, "supplier").where("s_acctbal > 0").select("s_suppkey", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"))
    j = l.join(s, (F.col("l_suppkey") == F.col("s_suppkey")) & (l.salt == s.salt)).groupBy("l_suppkey", l.salt).agg(F.count("*").alias("n"))
    return j.groupBy("l_suppkey").agg(F.sum("n").alias("n"))


# --- aggregates ---------------------------------------------------------------------------------------

_both("agg_filter_having__lineitem", "select l_suppkey, count(*) n, count(*) filter (where l_returnflag = 'R') returned, cast(sum(cast(l_quantity as decimal(18,2))) as double) quantity from lineitem group by l_suppkey having count(*) > 50")
_both("agg_distinct__lineitem", "select l_suppkey, count(distinct l_partkey) parts, count(distinct l_orderkey) orders from lineitem group by l_suppkey")
_both("agg_rollup__orders", "select o_orderstatus, o_orderpriority, count(*) n from orders group by rollup (o_orderstatus, o_orderpriority)")
_both("agg_cube__nation", "select n_name, c_mktsegment, count(*) n, grouping(n_name) g1, grouping(c_mktsegment) g2 from customer join nation on c_nationkey = n_nationkey group by cube (n_name, c_mktsegment)",
      "select n_name, c_mktsegment, count(*) n, grouping(n_name)::tinyint g1, grouping(c_mktsegment)::tinyint g2 from customer join nation on c_nationkey = n_nationkey group by cube (n_name, c_mktsegment)")
_both("agg_grouping_sets__documents", "select lang, source, count(*) n from documents group by grouping sets ((lang), (source), (lang, source), ())")
_both("agg_argmax__orders", "select o_custkey, max_by(o_orderkey, named_struct('p', o_totalprice, 'k', o_orderkey)) best from orders group by o_custkey", "select o_custkey, max_by(o_orderkey, (o_totalprice, o_orderkey)) best from orders group by o_custkey")
_both("agg_bools__labels", "select quality, bool_and(toxic = 0) clean, bool_or(toxic = 1) any_toxic, count_if(toxic = 1) n from labels group by quality", "select quality, bool_and(toxic = 0) clean, bool_or(toxic = 1) any_toxic, count(*) filter (where toxic = 1) n from labels group by quality")
_both("agg_bits__part", "select p_size % 7 k, bit_or(p_size) o, bit_and(p_size) a, bit_xor(p_size) x from part group by p_size % 7")
_both("agg_stats__embeddings", "select label, round(avg(cast(embedding[0] as double)), 6) mean, round(stddev_samp(cast(embedding[0] as double)), 6) sd, round(corr(cast(embedding[0] as double), cast(embedding[1] as double)), 6) r from embeddings group by label",
      "select label, round(avg(embedding[1]::double), 6) mean, round(stddev_samp(embedding[1]::double), 6) sd, round(corr(embedding[1]::double, embedding[2]::double), 6) r from embeddings group by label")
_both("agg_percentiles__orders", "select o_orderpriority, round(percentile(o_totalprice, 0.5), 4) median, round(percentile(o_totalprice, 0.9), 4) p90 from orders group by o_orderpriority", "select o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) median, round(quantile_cont(o_totalprice, 0.9), 4) p90 from orders group by o_orderpriority")
_both("agg_lists__nation", "select n_regionkey, array_join(array_sort(collect_list(n_name)), ',') names from nation group by n_regionkey", "select n_regionkey, string_agg(n_name, ',' order by n_name) names from nation group by n_regionkey")
_both("agg_histogram__events", "select width_bucket(value, 0, 100, 10) bucket, count(*) n from events group by 1", "select case when value < 0 then 0 when value >= 100 then 11 else floor(value / 10)::bigint + 1 end bucket, count(*) n from events group by 1")


@_query("agg_mode__supp_year", f"{_base_sql('supp_year')} select l_len len, first(ord order by n desc, ord) ord from (select len(ord) l_len, {_shown_sql('supp_year')} ord, n from c) group by 1")
def agg_mode(spark, sf_dir):
    c = mined(spark, sf_dir, "supp_year").clusters.select(F.size("ord").cast("bigint").alias("len"), shown(F.col("ord"), list(matrices.YEARS)).alias("ord"), "n_objects")
    return c.groupBy("len").agg(F.min_by("ord", F.struct(-F.col("n_objects"), F.col("ord"))).alias("ord"))


# --- windows -------------------------------------------------------------------------------------------

_both("window_ranks__supplier", "select s_suppkey, row_number() over (partition by s_nationkey order by s_acctbal, s_suppkey) rn, rank() over (partition by s_nationkey order by cast(s_acctbal / 1000 as int)) rk, dense_rank() over (partition by s_nationkey order by cast(s_acctbal / 1000 as int)) dr from supplier",
      "select s_suppkey, row_number() over (partition by s_nationkey order by s_acctbal, s_suppkey)::int rn, rank() over (partition by s_nationkey order by trunc(s_acctbal / 1000))::int rk, dense_rank() over (partition by s_nationkey order by trunc(s_acctbal / 1000))::int dr from supplier")
_both("window_ntile__customer", "select c_custkey, ntile(8) over (partition by c_nationkey order by c_custkey) g from customer", "select c_custkey, ntile(8) over (partition by c_nationkey order by c_custkey)::int g from customer")
_both("window_lag_lead__events", "select event_id, lag(event_id) over (partition by user_id order by ts, event_id) before, lead(event_id, 2) over (partition by user_id order by ts, event_id) after from events")
_both("window_running__orders", "select o_orderkey, cast(sum(cast(o_totalprice as decimal(18,2))) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding) as double) total from orders")
_both("window_moving__events", "select event_id, cast(sum(cast(value as decimal(18,2))) over (partition by user_id order by ts, event_id rows between 1 preceding and 1 following) as double) near from events")
_both("window_time_range__events", "select event_id, count(*) over (partition by user_id order by ts range between interval 1 hour preceding and current row) n from events")
_both("window_first_last__events", "select event_id, first_value(event_id) over w a, last_value(event_id) over w b, nth_value(event_id, 2) over w c from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)")
_both("window_distribution__part", "select p_partkey, round(percent_rank() over (partition by p_brand order by p_retailprice), 6) pr, round(cume_dist() over (partition by p_brand order by p_retailprice), 6) cd from part")
_both("window_share__documents", "select doc_id, round(n_chars / sum(n_chars) over (partition by lang), 9) share from documents")

# --- sorts, limits, sets ----------------------------------------------------------------------------------

_both("top_k__orders", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
_both("top_k_per_group__lineitem", "select l_suppkey, l_partkey, n from (select l_suppkey, l_partkey, count(*) n, row_number() over (partition by l_suppkey order by count(*) desc, l_partkey) rn from lineitem group by l_suppkey, l_partkey) where rn <= 3")
_both("limit_offset__customer", "select c_custkey, nullif(c_mktsegment, 'BUILDING') segment from customer order by segment nulls last, c_custkey limit 10 offset 5")
_both("sets_union__region", "select c_nationkey k from customer union select s_nationkey from supplier")
_both("sets_intersect__nation", "select c_nationkey k from customer intersect select s_nationkey from supplier")
_both("sets_except__customer", "select c_custkey k from customer except select o_custkey from orders")
_both("sets_intersect_all__labels", "select quality from labels where doc_id % 2 = 0 intersect all select quality from labels where doc_id % 3 = 0")
_both("sets_except_all__labels", "select toxic from labels where doc_id % 2 = 0 except all select toxic from labels where doc_id % 3 = 0")
_both("sets_intersect_all_whole__labels", "select quality k from labels intersect all select toxic from labels")
_both("sets_except_all_whole__labels", "select quality k from labels except all select toxic from labels")
_both("distinct__lineitem", "select distinct l_returnflag, l_linestatus from lineitem")


@_query("top_clusters__supp_month", f"{_base_sql('supp_month')} select seq, n * len(ord) area from c order by area desc, seq limit 10")
def top_clusters(spark, sf_dir):
    c = mined(spark, sf_dir, "supp_month").clusters.select("seq", (F.col("n_objects") * F.size("ord")).alias("area"))
    return c.orderBy(F.desc("area"), "seq").limit(10)


_JACCARD = f"""{_base_sql("supp_year")}
select x.seq "left", y.seq "right", round(k.n::double / (x.n + y.n - k.n), 6) jaccard from (
  select a.seq s, b.seq t, count(*) n from member a join member b on a.object_id = b.object_id and b.seq = a.seq + 1 group by 1, 2) k
join c x on x.seq = s join c y on y.seq = t"""


@_query("jaccard__supp_year", _JACCARD)
def jaccard(spark, sf_dir):
    sets = mined(spark, sf_dir, "supp_year").members.groupBy("seq").agg(F.collect_set("object_id").alias("s"))
    one, two = sets.select(F.col("seq").alias("left"), F.col("s").alias("a")), sets.select(F.col("seq").alias("right"), F.col("s").alias("b"))
    j = one.join(two, F.col("right") == F.col("left") + 1).withColumn("n", F.size(F.array_intersect("a", "b"))).where("n > 0")
    return j.select("left", "right", F.round(F.col("n") / F.size(F.array_union("a", "b")), 6).alias("jaccard"))


# --- scalar functions ---------------------------------------------------------------------------------------

_both("scalar_text__part", "select p_partkey, upper(p_brand) u, length(p_type) n, substring(p_name, 1, 5) s, replace(p_brand, '#', '-') r, concat_ws('/', p_brand, p_type) c, levenshtein(p_brand, 'Brand#15') d, regexp_replace(p_type, '[aeiou]', '') v from part",
      "select p_partkey, upper(p_brand) u, length(p_type)::int n, substring(p_name, 1, 5) s, replace(p_brand, '#', '-') r, concat_ws('/', p_brand, p_type) c, levenshtein(p_brand, 'Brand#15')::int d, regexp_replace(p_type, '[aeiou]', '', 'g') v from part")
_both("scalar_url__pages", "select page_id, parse_url(url, 'HOST') host, length(html) n from pages", "select page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) host, length(html)::int n from pages")
_both("scalar_dates__orders", "select o_orderkey, year(o_orderdate) y, quarter(o_orderdate) q, month(o_orderdate) m, day(o_orderdate) d, date_format(date_trunc('month', o_orderdate), 'yyyy-MM-dd') f, datediff(o_orderdate, timestamp '1995-01-01') n from orders",
      "select o_orderkey, year(o_orderdate)::int y, quarter(o_orderdate)::int q, month(o_orderdate)::int m, day(o_orderdate)::int d, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') f, date_diff('day', timestamp '1995-01-01', o_orderdate)::int n from orders")
_both("scalar_intervals__events", "select user_id, cast(unix_seconds(cast(max(ts) as timestamp)) - unix_seconds(cast(min(ts) as timestamp)) as bigint) span from events group by user_id", "select user_id, epoch(date_trunc('second', max(ts)))::bigint - epoch(date_trunc('second', min(ts)))::bigint span from events group by user_id")
_both("scalar_math__customer", "select c_custkey, round(ln(abs(c_acctbal) + 1), 6) l, round(sqrt(abs(c_acctbal)), 6) s, floor(c_acctbal) f, greatest(c_acctbal, 0.0) g, pmod(c_custkey, 7) p, c_custkey & 12 b from customer",
      "select c_custkey, round(ln(abs(c_acctbal) + 1), 6) l, round(sqrt(abs(c_acctbal)), 6) s, floor(c_acctbal)::bigint f, greatest(c_acctbal, 0.0) g, c_custkey % 7 p, c_custkey & 12 b from customer")
_both("scalar_arrays__embeddings", "select vec_id, size(filter(embedding, x -> x > 0)) positive, exists(embedding, x -> x > 0.3) large, array_position(array_sort(embedding), array_max(embedding)) place, round(aggregate(embedding, cast(0 as double), (s, x) -> s + cast(x as double) * cast(x as double)), 5) norm from embeddings",
      "select vec_id, len([x for x in embedding if x > 0])::int positive, len([x for x in embedding if x > 0.3]) > 0 large, list_position(list_sort(embedding), list_max(embedding))::bigint place, round(list_sum([x::double * x::double for x in embedding]), 5) norm from embeddings")
_both("scalar_maps__events", "select user_id, cast(element_at(m, 'click') as bigint) clicks, size(map_keys(m)) kinds from (select user_id, map_from_entries(collect_list(struct(event_type, n))) m from (select user_id, event_type, count(*) n from events group by user_id, event_type) group by user_id)",
      "select user_id, max(n) filter (where event_type = 'click') clicks, count(*)::int kinds from (select user_id, event_type, count(*) n from events group by user_id, event_type) group by user_id")
_both("scalar_json__events", "select user_id, event_type, cast(sum(cast(get_json_object(props, '$.k') as int)) as bigint) k, cast(sum(from_json(props, 'k int').k) as bigint) k2 from events group by user_id, event_type",
      "select user_id, event_type, sum((props->>'$.k')::int)::bigint k, sum((props->>'$.k')::int)::bigint k2 from events group by user_id, event_type")
_both("scalar_nulls__labels", "select d.doc_id, coalesce(l.quality, -1) q, nvl(l.toxic, 9) t, nullif(d.lang, 'en') l from documents d left join labels l on d.doc_id = l.doc_id", "select d.doc_id, coalesce(l.quality, -1) q, ifnull(l.toxic, 9) t, nullif(d.lang, 'en') l from documents d left join labels l on d.doc_id = l.doc_id")


@_query("scalar_order_text__supp_year", f"{_base_sql('supp_year')} select seq, {_shown_sql('supp_year')} ord, true same from c")
def order_text(spark, sf_dir):
    names = list(matrices.YEARS)
    c = mined(spark, sf_dir, "supp_year").clusters.withColumn("text", shown(F.col("ord"), names))
    return c.select("seq", F.col("text").alias("ord"), (parsed(F.col("text"), names) == F.col("ord")).alias("same"))


# --- functions in SQL -----------------------------------------------------------------------------------------


@_query("udf_sql__supp_year", f"{_base_sql('supp_year')} select object_id, max(case when a = 0 then v end) < max(case when a = 3 then v end) follows, 0.25::double adhesion from cells group by 1")
def udf_sql(spark, sf_dir):
    register_functions(spark)
    m = matrices.matrix(spark, sf_dir, "supp_year")
    m.select("object_id", F.transform("vals", lambda v: v.cast("double")).alias("vals")).createOrReplaceTempView("om_matrix")
    return spark.sql("select object_id, om_follows(vals, array(0, 3)) follows, om_adhesion(1L, 2L, 1, 2) adhesion from om_matrix")


@_query("udf_lis_equal__supp_year", f"select distinct object_id, true same from ({_cells_sql('supp_year')})")
def udf_lis(spark, sf_dir):
    m = ranked_matrix(spark, sf_dir, "supp_year")
    return m.select("object_id", (om_lis(F.transform("ranks", lambda r: r.cast("double"))) == O.lis(F.col("ranks"))).alias("same"))


@_query("udtf_order_space", "select m::int m, list_product([x::hugeint for x in range(11 - m, 11)])::bigint orders from range(1, 11) t(m)")
def udtf_space(spark, sf_dir):
    register_functions(spark)
    return spark.sql("select m, cast(orders as bigint) orders from order_space(10)")


@_query("closed_by_gaps__supp_year", f"{_base_sql('supp_year')} select {_shown_sql('supp_year')} ord from c")
def by_gaps(spark, sf_dir):
    x = mined(spark, sf_dir, "supp_year", "objects")
    closed = strict.closed_by_gaps(x.clusters, x.members, ranked_matrix(spark, sf_dir, "supp_year"))
    return closed.select(shown(F.col("ord"), list(matrices.YEARS)).alias("ord"))
