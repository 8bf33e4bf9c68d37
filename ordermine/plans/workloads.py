"""The experiment workloads as queries, with SQL twins that take another route.

SQL finds orders by listing every subset of an object's attributes, sorted by value: it shares no
logic with level-wise mining. Longest common subsequences are found there by trying every subset.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ordermine.functions import orders as O
from ordermine.operators import cost, experiments, greedy, lineage, merge, robustness, significance, strict, synth, tolerant
from ordermine.sources.matrices import ATTRS, matrix, normalise
from ordermine.storage import load, once, save


@dataclass(frozen=True)
class Setting:
    """Parameters of a matrix: least objects as a share of all, least length, how orders are found, and the longest one looked at."""

    name: str
    share: float
    l_min: int
    strategy: str = "occurrence"
    max_len: int | None = None


SETTINGS = {
    s.name: s
    for s in (
        Setting("supp_month", 0.10, 4, "bitwords"),
        Setting("supp_year", 0.10, 4),
        Setting("emb8", 0.04, 4, "bitwords"),
        Setting("emb18", 0.06, 4, "bitwords", 5),
        Setting("user_type", 0.05, 3),
        Setting("cust_prio", 0.02, 3),
        Setting("part_year", 0.02, 3, "two_pass"),
        Setting("conv_turn", 0.10, 3),
        Setting("doc_shape", 0.10, 3),
        Setting("page_tags", 0.05, 2),
        Setting("bench_chars", 0.10, 3),
    )
}
_once = once  # mined results are written tables: queries of one application share them


def ranked_matrix(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return _once(spark, (sf_dir, name, "ranks"), lambda: save(normalise(matrix(spark, sf_dir, name))))


def least_objects(m: DataFrame, s: Setting) -> int:
    return max(2, round(m.count() * s.share))


def searched(spark: SparkSession, sf_dir: str, name: str, strategy: str | None = None) -> strict.Found:
    """All frequent orders of a matrix: what is maximal among them is chosen from one search."""
    s = SETTINGS[name]
    how = strategy or s.strategy

    def make() -> strict.Found:
        m = ranked_matrix(spark, sf_dir, name)
        return strict.search(m, least_objects(m, s), s.max_len, how)

    return _once(spark, (sf_dir, name, how, "search"), make)


def mined(spark: SparkSession, sf_dir: str, name: str, maximality: str = "closed", strategy: str | None = None) -> strict.Mined:
    return _once(
        spark,
        (sf_dir, name, maximality, strategy or SETTINGS[name].strategy),
        lambda: strict.clusters_of(searched(spark, sf_dir, name, strategy), SETTINGS[name].l_min, maximality),
    )


def merged(spark: SparkSession, sf_dir: str, name: str, levels: int = 0, **options) -> greedy.Merged:
    key = (sf_dir, name, "merged", levels, tuple(sorted(options.items())))
    return _once(spark, key, lambda: greedy.hierarchy(mined(spark, sf_dir, name), ranked_matrix(spark, sf_dir, name), levels=levels, **options))


def _named(name: str):
    return O.shown(F.col("ord"), list(ATTRS[name])).alias("ord")


# --- matrices in SQL ---------------------------------------------------------------------------

_EXACT = "::decimal(18,2)"


def _place(column: str, values) -> str:
    return f"list_position([{', '.join(repr(v) for v in values)}], {column}) - 1"


def _cells_sql(name: str) -> str:
    """``object_id``, ``a``, ``v`` in SQL."""
    n = len(ATTRS[name])
    if name.startswith("emb"):
        return f"select vec_id object_id, unnest(range({n})) a, unnest(embedding[1:{n}])::double v from embeddings"
    by = {
        "supp_month": ("lineitem", "l_suppkey", "month(l_shipdate) - 1", f"sum(l_extendedprice{_EXACT})"),
        "supp_year": ("lineitem", "l_suppkey", "year(l_shipdate) - 1995", f"sum(l_extendedprice{_EXACT})"),
        "user_type": ("events", "user_id", _place("event_type", ATTRS["user_type"]), "avg(value)"),
        "user_hour": ("events", "user_id", "hour(ts)", "avg(value)"),
        "cust_prio": ("orders", "o_custkey", _place("o_orderpriority", ATTRS["cust_prio"]), f"sum(o_totalprice{_EXACT})"),
        "part_year": ("lineitem", "l_partkey", "year(l_shipdate) - 1995", f"sum(l_quantity{_EXACT})"),
        "brand_month": ("lineitem join part on l_partkey = p_partkey", "regexp_extract(p_brand, '(\\d+)', 1)", "month(l_shipdate) - 1", f"sum(l_extendedprice{_EXACT})"),
        "conv_turn": ("conversations", "conv_id", "turn", "sum(length(text))"),
    }
    if name in by:
        table, key, a, v = by[name]
        inner = f"select ({key})::bigint object_id, ({a})::int a, {v} v from {table} group by 1, 2"
        return f"select * from ({inner}) where a between 0 and {n - 1}"
    count = lambda t, p: f"len(regexp_extract_all({t}, '{p}'))"
    if name == "doc_shape":
        t = "coalesce(text, '')"
        words = f"[w for w in regexp_split_to_array(lower({t}), '\\s+') if w <> '']"
        vals = [f"len({words})", f"len(string_split({t}, chr(10)))", count(t, "[0-9]"), count(t, "[.,;:!?]"), count(t, "[A-Z]"), f"len(list_distinct({words}))"]
        table, key = "documents", "doc_id"
    elif name == "page_tags":
        vals, table, key = [count("html", f"<{tag}[ >]") for tag in ATTRS[name]], "pages", "page_id"
    else:
        t = "lower(text)"
        vals = [count(t, "[aeiou]"), count(t, "[b-df-hj-np-tv-z]"), count(t, " "), count(t, "[.,]"), count("text", "[A-Z]")]
        table, key = "benchmark", "item_id"
    return f"select {key} object_id, unnest(range({n})) a, unnest([{', '.join(f'{v}::double' for v in vals)}]) v from {table}"


def _base_sql(name: str) -> str:
    """Cells, every order that an object follows (``occ``), valid orders (``f``), and closed clusters in sequence (``c``)."""
    s, n = SETTINGS[name], len(ATTRS[name])
    return f"""
with cells as materialized ({_cells_sql(name)}
), size as (select greatest(2, round_even(count(distinct object_id) * {s.share}, 0))::bigint s_min from cells
), occ as materialized (
  select object_id, m, list(a order by v) ord from cells join (select m from range(1, {2**n}) t(m) where bit_count(m) <= {s.max_len or n}) on (m >> a) & 1 = 1
  where v is not null group by object_id, m having count(distinct v) = count(*) and count(*) = bit_count(m::bigint)
), f as materialized (select ord, count(*)::bigint n from occ group by ord having count(*) >= (select s_min from size)
), less as (
  select ord[:k - 1] || ord[k + 1:] ord, max(n) n from (select ord, n, unnest(range(1, len(ord) + 1)) k from f) group by 1
), c as materialized (
  select (row_number() over (order by f.ord) - 1)::bigint seq, f.ord, f.n
  from f left join less on f.ord = less.ord where len(f.ord) >= {s.l_min} and (less.n is null or less.n < f.n)
), member as (select c.seq, occ.object_id from c join occ on c.ord = occ.ord)"""


def _shown_sql(name: str, column: str = "ord") -> str:
    names = ", ".join(f"'{a}'" for a in ATTRS[name])
    return f"array_to_string([[{names}][x + 1] for x in {column}], '>')"


def _rise_sql(values: str) -> str:
    """Longest strict rise of a list, by trying every subset of its places."""
    return (
        f"(select coalesce(max(len(s)), 0) from (select [{values}[i] for i in range(1, len({values}) + 1) if (m >> (i - 1)) & 1 = 1] s"
        f" from (select unnest(range(0, (1 << len({values})))) m)) where s = list_sort(s) and len(list_distinct(s)) = len(s))"
    )


# --- queries -------------------------------------------------------------------------------------

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _query(key: str, sql: str | None = None):
    def add(f):
        QUERIES[key] = f
        if sql is not None:
            SQL[key] = sql
        return f

    return add


def _strict_queries(name: str) -> None:
    base, show = _base_sql(name), partial(_shown_sql, name)

    @_query(f"strict_all__{name}", f"{base} select {show()} ord, n n_objects from f where len(ord) >= {SETTINGS[name].l_min}")
    def every(spark, sf_dir):
        return mined(spark, sf_dir, name, "objects").clusters.select(_named(name), "n_objects")

    @_query(f"strict_closed__{name}", f"{base} select seq, {show()} ord, n n_objects from c")
    def closed(spark, sf_dir):
        return mined(spark, sf_dir, name).clusters.select("seq", _named(name), "n_objects")

    longest = f"{base} select {show('f.ord')} ord, f.n n_objects from f left join less on f.ord = less.ord where less.n is null and len(f.ord) >= {SETTINGS[name].l_min}"

    @_query(f"strict_longest__{name}", longest)
    def most(spark, sf_dir):
        return mined(spark, sf_dir, name, "longest").clusters.select(_named(name), "n_objects")

    @_query(f"strict_members__{name}", f"{base} select seq, object_id from member")
    def who(spark, sf_dir):
        return mined(spark, sf_dir, name).members.select("seq", "object_id")

    n = len(ATTRS[name])
    whole = f"with cells as ({_cells_sql(name)})"
    full = f"{whole} select object_id, case when count(distinct v) = {n} then {show('list(a order by v)')} end ord from cells group by object_id"

    @_query(f"induced_order__{name}", full)
    def order(spark, sf_dir):
        m = ranked_matrix(spark, sf_dir, name)
        every = F.array(*(F.lit(k) for k in range(n)))
        return m.select("object_id", O.induced_order(F.col("ranks"), every).alias("ord")).select("object_id", _named(name))


for _name in SETTINGS:
    if _name != "emb18":  # listing its subsets takes SQL half a minute a query
        _strict_queries(_name)


@_query("strict_closed__emb18", f"{_base_sql('emb18')} select seq, {_shown_sql('emb18')} ord, n n_objects from c")
def closed_emb18(spark, sf_dir):
    return mined(spark, sf_dir, "emb18").clusters.select("seq", _named("emb18"), "n_objects")


for _name, _strategies in {"supp_year": ("bitwords", "two_pass", "dfs"), "supp_month": ("occurrence", "two_pass"), "part_year": ("occurrence", "bitwords")}.items():
    for _strategy in _strategies:

        @_query(f"strict_{_strategy}__{_name}", f"{_base_sql(_name)} select seq, {_shown_sql(_name)} ord, n n_objects from c")
        def by_strategy(spark, sf_dir, name=_name, strategy=_strategy):
            return mined(spark, sf_dir, name, strategy=strategy).clusters.select("seq", _named(name), "n_objects")

        @_query(f"strict_members_{_strategy}__{_name}", f"{_base_sql(_name)} select seq, object_id from member")
        def who_by_strategy(spark, sf_dir, name=_name, strategy=_strategy):
            return mined(spark, sf_dir, name, strategy=strategy).members.select("seq", "object_id")


def _merge_queries(name: str, delta_s: str = "0.2") -> None:
    base = _base_sql(name)
    pairs = f"""{base}, inter as (
  select a.seq l, b.seq r, count(*) n_inter from member a join member b on a.object_id = b.object_id and a.seq < b.seq group by 1, 2
), op as materialized (
  select l, r, n_inter, x.n + y.n - n_inter n_union, x.ord o1, y.ord o2
  from inter join c x on x.seq = l join c y on y.seq = r where n_inter * 5 >= (x.n + y.n - n_inter) * 1
), ballot as (
  select l, r, occ.ord, count(*) n from op join member a on a.seq = l join member b on b.seq = r and a.object_id = b.object_id
  join occ on occ.object_id = a.object_id
    and occ.m = (select sum(1 << e) from (select distinct unnest(o1 || o2) e)) group by 1, 2, 3
), vote as materialized (select l, r, first(ord order by n desc, ord) ord, max(n) n_core from ballot group by 1, 2)"""

    @_query(f"overlap_pairs__{name}", f'{pairs} select l "left", r "right", n_inter, n_union from op')
    def overlap(spark, sf_dir):
        x = mined(spark, sf_dir, name)
        return merge.overlap_pairs(x.clusters, x.members, delta_s)

    @_query(f"overlap_pairs_bits__{name}", f'{pairs} select l "left", r "right", n_inter, n_union from op')
    def overlap_bits(spark, sf_dir):
        x = mined(spark, sf_dir, name)
        return merge.overlap_pairs_bits(x.clusters, x.members, delta_s)

    rate = f"""{base}, inter as (
  select a.seq l, b.seq r, count(*) n_inter from member a join member b on a.object_id = b.object_id and a.seq < b.seq group by 1, 2
), t as (select unnest([1, 2, 3, 4, 5]) tenths
), p as (
  select tenths, count(*) filter (where n_inter * 10 >= (x.n + y.n - n_inter) * tenths) passed
  from inter join c x on x.seq = l join c y on y.seq = r cross join t group by tenths
), k as (select count(*) n from c)
select '0.' || tenths delta_s, (k.n * (k.n - 1) // 2)::bigint pairs, passed::bigint passed,
  round(100.0 * (k.n * (k.n - 1) // 2 - passed) / (k.n * (k.n - 1) // 2), 4) prefiltered_pct from p, k"""

    @_query(f"prefilter_rate_initial__{name}", rate)
    def prefiltered(spark, sf_dir):
        x = mined(spark, sf_dir, name)
        n = x.clusters.count()
        total = n * (n - 1) // 2
        counts = save(merge.overlap_counts(x.clusters, x.members, "0.1"))
        tenths = counts.select("n_inter", "n_union", F.explode(F.sequence(F.lit(1), F.lit(5))).alias("t"))
        passed = tenths.groupBy("t").agg(F.count_if(F.col("n_inter") * 10 >= F.col("n_union") * F.col("t")).alias("passed"))
        return passed.select(
            F.concat(F.lit("0."), F.col("t").cast("string")).alias("delta_s"),
            F.lit(total).cast("bigint").alias("pairs"),
            "passed",
            F.round(F.lit(100.0) * (F.lit(total) - F.col("passed")) / F.lit(total), 4).alias("prefiltered_pct"),
        )

    @_query(f"vote__{name}", f'{pairs} select l "left", r "right", {_shown_sql(name)} ord, n_core from vote')
    def voted(spark, sf_dir):
        x, m = mined(spark, sf_dir, name), ranked_matrix(spark, sf_dir, name)
        some = save(merge.overlap_pairs(x.clusters, x.members, delta_s))
        return merge.vote(some, x.clusters, x.members, m).select("left", "right", _named(name), "n_core")

    steps = f"""{pairs}, able as (
  select op.*, vote.ord, vote.n_core from op join vote on op.l = vote.l and op.r = vote.r
), near as (
  select l, r, min({_rise_sql("vals")}) min_lcs from (
    select l, r, object_id, list(v order by k) vals from (
      select l, r, u.object_id, unnest(ord) a, unnest(range(len(ord))) k from able
      join (select distinct op.l l2, op.r r2, member.object_id from op join member on member.seq in (op.l, op.r)) u on u.l2 = l and u.r2 = r
      where n_core * 5 >= n_union * 1
    ) join cells using (object_id, a) group by 1, 2, 3
  ) group by 1, 2
), likeness as (
  select l, r, {_rise_sql("places")} lcs from (
    select l, r, [list_position(o2, a) for a in o1 if list_contains(o2, a)] places from able)
)"""
    tests = f"""{steps}
select able.l "left", able.r "right", n_inter, n_union, {_shown_sql(name, "able.ord")} ord, n_core, min_lcs::int min_lcs,
  round((n_core * lcs)::double / (n_union * len(able.ord))::double, 6) adhesion,
  coalesce(min_lcs * 5 >= len(able.ord) * 3, false) valid
from able left join near using (l, r) left join likeness using (l, r)"""

    @_query(f"merge_test__{name}", tests)
    def full(spark, sf_dir):
        x, m = mined(spark, sf_dir, name), ranked_matrix(spark, sf_dir, name)
        some = save(merge.overlap_pairs(x.clusters, x.members, delta_s))
        done = merge.full_test(some, x.clusters, x.members, m, "0.6", delta_s).where("ord is not null")
        return done.select("left", "right", "n_inter", "n_union", _named(name), "n_core", "min_lcs", F.round("adhesion", 6).alias("adhesion"), "valid")

    @_query(f"merge_test_exclusive__{name}", tests.replace("* 5 >= ", "* 5 > "))
    def full_exclusive(spark, sf_dir):
        x, m = mined(spark, sf_dir, name), ranked_matrix(spark, sf_dir, name)
        some = save(merge.overlap_pairs(x.clusters, x.members, delta_s, "exclusive"))
        done = merge.full_test(some, x.clusters, x.members, m, "0.6", delta_s, "exclusive").where("ord is not null")
        return done.select("left", "right", "n_inter", "n_union", _named(name), "n_core", "min_lcs", F.round("adhesion", 6).alias("adhesion"), "valid")

    @_query(f"adhesion_initial__{name}", f'select "left", "right", adhesion from ({tests}) where valid')
    def queued(spark, sf_dir):
        x, m = mined(spark, sf_dir, name), ranked_matrix(spark, sf_dir, name)
        some = save(merge.overlap_pairs(x.clusters, x.members, delta_s))
        return merge.full_test(some, x.clusters, x.members, m, "0.6", delta_s).where("valid").select("left", "right", F.round("adhesion", 6).alias("adhesion"))

    born = f"""{steps}
select l "left", r "right", {_shown_sql(name, "able.ord")} ord, n_union n_objects, n_core from able join near using (l, r) where min_lcs * 5 >= len(able.ord) * 3"""

    @_query(f"merge_apply__{name}", born)
    def children(spark, sf_dir):
        x, m = mined(spark, sf_dir, name), ranked_matrix(spark, sf_dir, name)
        some = save(merge.overlap_pairs(x.clusters, x.members, delta_s))
        good = merge.full_test(some, x.clusters, x.members, m, "0.6", delta_s).where("valid").select("left", "right", "ord")
        chosen = save(good.withColumn("child", F.xxhash64("left", "right")))
        new, _ = merge.apply(chosen, x.clusters, x.members, m)
        rows = new.join(chosen.select("child", "left", "right"), F.col("seq") == F.col("child"))
        return rows.select("left", "right", _named(name), "n_objects", "n_core")

    none = "select 0::bigint seq, 0::bigint n_objects, 0::bigint n_core, 0::int min_lcs where false"

    for levels in (0, 3, 6):

        @_query(f"hierarchy_{levels}_violations__{name}", none)
        def violations(spark, sf_dir, levels=levels):
            r = merged(spark, sf_dir, name, levels)
            checked = tolerant.check(ranked_matrix(spark, sf_dir, name), r.clusters, r.members, "0.6", delta_s)
            wrong = checked.join(r.clusters.select("seq", F.col("n_core").alias("said")), "seq").where(~F.col("valid") | (F.col("said") != F.col("n_core")))
            return wrong.select("seq", "n_objects", "n_core", "min_lcs")

        @_query(f"hierarchy_{levels}__{name}")
        def final(spark, sf_dir, levels=levels):
            return merged(spark, sf_dir, name, levels).clusters.select("seq", _named(name), "n_objects", "n_core")

        @_query(f"hierarchy_{levels}_metrics__{name}")
        def metrics(spark, sf_dir, levels=levels):
            return merged(spark, sf_dir, name, levels).metrics

        conserved = f"{base} select count(*)::bigint strict_clusters, true conserved from c"

        @_query(f"hierarchy_{levels}_conserved__{name}", conserved)
        def kept(spark, sf_dir, levels=levels):
            r = merged(spark, sf_dir, name, levels)
            final = r.clusters.agg(F.count("*").alias("n"))
            sums = r.metrics.agg(F.sum("merges").alias("merges"), F.max("clusters_in").alias("strict_clusters"))
            return final.crossJoin(sums).select("strict_clusters", (F.col("strict_clusters") - F.col("merges") == F.col("n")).alias("conserved"))

    @_query(f"lineage__{name}")
    def edges(spark, sf_dir):
        return merged(spark, sf_dir, name).lineage

    @_query(f"leaves__{name}")
    def down(spark, sf_dir):
        r = merged(spark, sf_dir, name)
        return lineage.leaves(r.lineage, r.clusters)


for _name in ("supp_year", "user_type"):
    _merge_queries(_name)


#: Clusters that aren't strict: the followers of each closed order, and every tenth object beside them.
_WIDER = f"""{_base_sql("supp_year")}, cand as (
  select seq, object_id from member
  union select c.seq, o.object_id from c join (select distinct object_id from cells) o on o.object_id % 10 = c.seq % 10
), along as (
  select seq, object_id, len, list(v order by k) vals
  from (select seq, len(ord) len, unnest(ord) a, unnest(range(len(ord))) k from c) join cand using (seq) join cells using (object_id, a) group by 1, 2, 3
), risen as (select seq, object_id, len, {_rise_sql("vals")} rise from along
), per as (
  select seq, len, count(*)::bigint n_objects, count(*) filter (where rise = len)::bigint n_core, min(rise)::int min_lcs from risen group by 1, 2
)"""


def wider(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Clusters and members of ``_WIDER``."""
    x, m = mined(spark, sf_dir, "supp_year"), ranked_matrix(spark, sf_dir, "supp_year")
    beside = x.clusters.select("seq", (F.col("seq") % 10).alias("tenth")).join(m.select("object_id", (F.col("object_id") % 10).alias("tenth")), "tenth")
    return x.clusters, x.members.select("seq", "object_id").union(beside.select("seq", "object_id")).distinct()


for _boundary, _sign in (("inclusive", ">="), ("exclusive", ">")):
    _suffix = "" if _boundary == "inclusive" else "_exclusive"
    _sql = f"""{_WIDER} select seq, n_objects, n_core, min_lcs, min_lcs * 5 {_sign} len * 3 consistent, n_core * 5 {_sign} n_objects * 1 supported,
  min_lcs * 5 {_sign} len * 3 and n_core * 5 {_sign} n_objects * 1 valid from per"""

    @_query(f"tolerant_check{_suffix}__supp_year", _sql)
    def tolerant_check(spark, sf_dir, boundary=_boundary):
        return tolerant.check(ranked_matrix(spark, sf_dir, "supp_year"), *wider(spark, sf_dir), "0.6", "0.2", boundary)


@_query("core__supp_year", f"{_WIDER} select seq, object_id from risen where rise = len")
def core(spark, sf_dir):
    return tolerant.core(ranked_matrix(spark, sf_dir, "supp_year"), *wider(spark, sf_dir))


@_query("is_strict_cluster__supp_year", f"{_WIDER} select seq, n_core = n_objects and n_objects >= 12 and len >= 4 valid from per")
def is_strict(spark, sf_dir):
    clusters, members = wider(spark, sf_dir)
    return strict.is_strict_cluster(ranked_matrix(spark, sf_dir, "supp_year"), members, clusters, 12, 4)


@_query("follows__supp_year", f"{_base_sql('supp_year')} select object_id, {_shown_sql('supp_year')} ord from occ where ord in ([0, 1, 2]::bigint[], [6, 5, 4, 3]::bigint[], [2, 4]::bigint[], [5]::bigint[])")
def follows(spark, sf_dir):
    m = ranked_matrix(spark, sf_dir, "supp_year")
    given = F.array(*(F.array(*map(F.lit, o)) for o in ((0, 1, 2), (6, 5, 4, 3), (2, 4), (5,))))
    return m.select("object_id", F.explode(F.filter(given, lambda o: O.follows(F.col("ranks"), o))).alias("ord")).select("object_id", _named("supp_year"))


@_query("fifo__supp_year", f"{_base_sql('supp_year')} select (row_number() over (order by ord) - 1)::bigint seq, {_shown_sql('supp_year')} ord, n from f")
def fifo(spark, sf_dir):
    return strict.fifo(searched(spark, sf_dir, "supp_year").orders).select("seq", _named("supp_year"), "n")


_PARTS = f"""{_base_sql("supp_year")}, p as (select x.seq "left", y.seq "right", [list_position(y.ord, a) for a in x.ord[:3]] places from c x join c y on x.seq <> y.seq)
select "left", "right" from p where list_count(places) = 3 and places = list_sort(places)"""


@_query("suborder__supp_year", _PARTS)
def suborder(spark, sf_dir):
    c = mined(spark, sf_dir, "supp_year").clusters
    one = c.select(F.col("seq").alias("left"), F.slice("ord", 1, 3).alias("part"))
    both = one.join(c.select(F.col("seq").alias("right"), "ord"), F.col("left") != F.col("right"))
    return both.where(O.is_suborder(F.col("part"), F.col("ord"))).select("left", "right")


_GROUPED = f"""with cells as (select object_id, a, v::double v from ({_cells_sql("supp_year")})), g as (
  select object_id, a, v, case when v - lag(v) over w < 5000.0 then 0 else 1 end starts from cells window w as (partition by object_id order by v)
) select object_id, a::int attr_idx, (sum(starts) over (partition by object_id order by v range unbounded preceding) - 1)::int "rank" from g"""


@_query("pregroup__supp_year", _GROUPED)
def pregrouped(spark, sf_dir):
    return strict.pregroup(_as_doubles(matrix(spark, sf_dir, "supp_year")), 5000.0).select("object_id", F.posexplode("ranks").alias("attr_idx", "rank"))


def _as_doubles(m: DataFrame) -> DataFrame:
    return m.select("object_id", F.transform("vals", lambda v: v.cast("double")).alias("vals"))


_LCS = f"""{_base_sql("supp_year")}
select object_id, {_rise_sql("vals")}::int lcs from (select object_id, list(v order by a) vals from cells group by object_id)"""


@_query("lcs_object__supp_year", _LCS)
def lcs_object(spark, sf_dir):
    order = F.array(*(F.lit(k) for k in range(len(ATTRS["supp_year"]))))
    return ranked_matrix(spark, sf_dir, "supp_year").select("object_id", O.lcs_object(F.col("ranks"), order).alias("lcs"))


_LCS2 = f"""{_base_sql("supp_year")}
select "left", "right", {_rise_sql("places")}::int lcs from (
  select x.seq "left", y.seq "right", [list_position(y.ord, a) for a in x.ord if list_contains(y.ord, a)] places
  from c x join c y on y.seq = x.seq + 1)"""


@_query("lcs_orders__supp_year", _LCS2)
def lcs_orders(spark, sf_dir):
    c = mined(spark, sf_dir, "supp_year").clusters
    one = c.select(F.col("seq").alias("left"), F.col("ord").alias("a"), (F.col("seq") + 1).alias("right"))
    return one.join(c.select(F.col("seq").alias("right"), F.col("ord").alias("b")), "right").select("left", "right", O.lcs_orders(F.col("a"), F.col("b")).alias("lcs"))


_SUPPORT = f"""{_base_sql("supp_year")}
select {_shown_sql("supp_year", "o.ord")} ord, count(occ.object_id)::bigint n
from (select [0, 1, 2] ord union all select [6, 5, 4, 3] union all select [2, 4]) o left join occ on o.ord = occ.ord group by o.ord"""


@_query("support__supp_year", _SUPPORT)
def support(spark, sf_dir):
    given = spark.createDataFrame([([0, 1, 2],), ([6, 5, 4, 3],), ([2, 4],)], "ord array<int>")
    return strict.support(ranked_matrix(spark, sf_dir, "supp_year"), given).select(_named("supp_year"), "n")


@_query("group_slices__supp_year", f"{_base_sql('supp_year')} select seq, (select max(i) from range(16) t(i) where (i * (select count(*) from c)) // 16 <= seq)::int grp from c")
def group_slices(spark, sf_dir):
    c = mined(spark, sf_dir, "supp_year").clusters
    return c.select("seq", greedy.slice_of(F.col("seq"), c.count(), 16).alias("grp"))


@_query("chance_lift__supp_year", f"{_base_sql('supp_year')} select seq, round((n * [1, 1, 2, 6, 24, 120, 720, 5040][len(ord) + 1])::double / (select count(distinct object_id) from cells), 6) lift from c")
def chance_lift(spark, sf_dir):
    n = ranked_matrix(spark, sf_dir, "supp_year").count()
    return mined(spark, sf_dir, "supp_year").clusters.select(
        "seq", F.round((F.col("n_objects") * F.factorial(F.size("ord"))).cast("double") / F.lit(n), 6).alias("lift")
    )




@_query("order_space", "select m::int m, list_product([x::hugeint for x in range(19 - m, 19)])::bigint orders from range(1, 19) t(m)")
def order_space(spark, sf_dir):
    return cost.order_space(spark, 18).select("m", F.col("orders").cast("bigint").alias("orders"))


#: Fractions and levels come from a table: a line's share of the largest quantity, 50, and the lines before it in its order.
_RATIO = """
with g as (select distinct l_quantity / 50 p, l_linenumber - 1 n from lineitem where l_quantity > 0 and l_quantity <= 50 and l_linenumber > 0
), k as (select p, n, unnest(range(0, n + 1)) k from g)
select p, n::int n, round(sum(power(p, 2 * (n - k)) / power(2.0, k)), 9) exact,
  round(2 * power(p, 2 * n + 2) / (2 * p * p - 1), 9) + 0.0 printed from k group by p, n"""


@_query("hierarchy_ratio", _RATIO)
def hierarchy_ratio(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem").where("l_quantity > 0 and l_quantity <= 50 and l_linenumber > 0")
    grid = lines.select((F.col("l_quantity") / 50).alias("p"), (F.col("l_linenumber") - 1).alias("n")).distinct()
    return cost.ratios_of(grid).select("p", "n", F.round("exact", 9).alias("exact"), F.round("printed", 9).alias("printed"))


# --- robustness -----------------------------------------------------------------------------------

_TURN = """
with t as (
  select vec_id // 10 trial, list_sort([x::double * 8 for x in embedding[1:8]]) vals, [x::double * 8 for x in embedding[9:16]] noise from embeddings
), c as (
  select trial, vals[k + 1] - vals[k] gap, noise[k] - noise[k + 1] push from (select *, unnest(range(1, 8)) k from t)
), s as (select trial, min(gap / push) scale from c where push > 0 group by trial
), r as (select trial::bigint trial, ceil(scale * scale / 1e-7)::bigint steps from s)"""


@_query("robust_strict_turning__embeddings", f"{_TURN} select trial, steps from r")
def robust_strict(spark, sf_dir):
    trials = synth.embedding_trials(load(spark, sf_dir, "embeddings"))
    return robustness.strict_turning_points(trials).select("trial", "steps")


@_query("turning_histogram__embeddings", f"{_TURN} select floor(log10(steps * 1e-7) / 0.25) * 0.25 bin, count(*)::bigint n from r where steps > 0 group by 1")
def turning_histogram(spark, sf_dir):
    points = robustness.strict_turning_points(synth.embedding_trials(load(spark, sf_dir, "embeddings")))
    return robustness.histogram(points).select("bin", "n")


def _trials(spark, n: int = 1000) -> DataFrame:
    return _once(spark, ("trials", n), lambda: save(synth.trials(spark, n)))


def _all_points(spark) -> DataFrame:
    t = _trials(spark)
    return robustness.strict_turning_points(t).unionByName(robustness.tolerant_turning_points(t))


@_query("robust_turning__trials")
def robust_trials(spark, sf_dir):
    return _all_points(spark)


@_query("robust_histogram__trials")
def robust_histogram(spark, sf_dir):
    return robustness.histogram(_all_points(spark))


@_query("robust_gap__trials")
def robust_gap(spark, sf_dir):
    return robustness.gap(_all_points(spark))


@_query("robust_fresh__trials")
def robust_fresh(spark, sf_dir):
    """Under new noise at every step, walked in steps of 1e-7, or in 200 steps of a bracket that has more."""
    return robustness.fresh_turning_points(_trials(spark))


@_query("robust_voted__trials")
def robust_voted(spark, sf_dir):
    return robustness.tolerant_turning_points(_trials(spark), consensus="vote")


# --- significance ----------------------------------------------------------------------------------

_CATEGORY_SQL = {
    "nation": "select s_suppkey object_id, n_name category from supplier join nation on s_nationkey = n_nationkey",
    "region": "select s_suppkey object_id, r_name category from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey",
    "segment": "select c_custkey object_id, c_mktsegment category from customer",
    "label": "select vec_id object_id, label::varchar category from embeddings",
    "lang": "select doc_id object_id, lang category from documents",
    "brand": "select p_partkey object_id, p_brand category from part",
}


def _fisher_sql(name: str, category: str, first: str = "k") -> str:
    choose = lambda n, k: f"(lgamma({n} + 1) - lgamma({k} + 1) - lgamma({n} - {k} + 1))"
    mass = f"{choose('cat_total', 'i')} + {choose('(universe - cat_total)', '(m - i)')} - {choose('universe', 'm')}"
    return f"""{_base_sql(name)}, u as (select distinct object_id from cells
), cat as (select object_id, category from ({_CATEGORY_SQL[category]}) join u using (object_id) where category is not null
), tot as (select category, count(*) cat_total from cat group by 1
), hit as (
  select seq, category, count(*) k, cat_total, (select count(*) from u) universe, c.n m
  from member join cat using (object_id) join tot using (category) join c using (seq) group by seq, category, cat_total, c.n
), x as (select *, unnest(range({first}, least(m, cat_total) + 1)) i from hit
), y as (select seq, category, k, m, cat_total, universe, i, {mass} l from x
), fisher as materialized (
  select seq, category, k, m, cat_total, universe, least(0.0, (max(l) + ln(sum(exp(l - z)))) / ln(10)) log10_p
  from (select *, max(l) over (partition by seq, category) z from y) group by 1, 2, 3, 4, 5, 6
)"""


def _fisher(spark, sf_dir, name: str, category: str) -> DataFrame:
    x = mined(spark, sf_dir, name)
    cats = significance.categories(spark, sf_dir, category)
    return _once(spark, (sf_dir, name, category, "fisher"), lambda: save(significance.fisher(x.members, cats, ranked_matrix(spark, sf_dir, name))))


def _significance_queries(name: str, category: str) -> None:
    sql = _fisher_sql(name, category)

    @_query(f"fisher__{name}_{category}", f"{sql} select seq, category, k, m, cat_total, universe, round(log10_p, 6) log10_p from fisher")
    def found(spark, sf_dir):
        return _fisher(spark, sf_dir, name, category).select("seq", "category", "k", "m", "cat_total", "universe", F.round("log10_p", 6).alias("log10_p"))

    mass = _fisher_sql(name, category, "greatest(0, m + cat_total - universe)").split(", fisher as materialized")[0]
    both = f"""{mass}, own as (select seq, category, l + 1e-7 most from y where i = k)
select seq, category, round(least(0.0, ln(sum(exp(l - most))) / ln(10) + max(most) / ln(10)), 6) log10_p
from y join own using (seq, category) where l <= most group by 1, 2"""

    if name != "emb8":  # nine thousand tables of two tails each

        @_query(f"fisher_two_sided__{name}_{category}", both)
        def two_sided(spark, sf_dir):
            x = mined(spark, sf_dir, name)
            cats = significance.categories(spark, sf_dir, category)
            done = significance.fisher(x.members, cats, ranked_matrix(spark, sf_dir, name), "two-sided")
            return done.select("seq", "category", F.round("log10_p", 6).alias("log10_p"))

    counts = f"{sql}, strong as (select c.seq, count(fisher.seq) filter (where log10_p <= log10(0.01)) n_strong from c left join fisher using (seq) group by c.seq)"

    @_query(f"strong_counts__{name}_{category}", f"{counts} select seq, n_strong from strong")
    def strong(spark, sf_dir):
        return significance.strong(_fisher(spark, sf_dir, name, category), mined(spark, sf_dir, name).clusters, 0.01)

    @_query(f"strong_distribution__{name}_{category}", f"{counts} select n_strong, count(*)::bigint clusters, count(*) filter (where n_strong > 0)::bigint above from strong group by rollup (n_strong)")
    def distribution(spark, sf_dir):
        return significance.distribution(significance.strong(_fisher(spark, sf_dir, name, category), mined(spark, sf_dir, name).clusters, 0.01), 0)

    cuts = f"""{sql}, cut as (select unnest([0.1, 0.01, 0.001, 1e-6, 1e-9]::double[]) c)
select round(log10(cut.c), 9) log10_cutoff, count(*) filter (where log10_p <= log10(cut.c))::bigint strong_pairs,
  count(distinct case when log10_p <= log10(cut.c) then seq end)::bigint clusters_with_any from fisher cross join cut group by cut.c"""

    @_query(f"cutoff_sweep__{name}_{category}", cuts)
    def cutoffs(spark, sf_dir):
        swept = significance.sweep(_fisher(spark, sf_dir, name, category), [0.1, 0.01, 0.001, 1e-6, 1e-9])
        return swept.withColumn("log10_cutoff", F.round("log10_cutoff", 9))


for _pair in (("supp_year", "nation"), ("supp_month", "region"), ("cust_prio", "segment"), ("doc_shape", "lang"), ("emb8", "label")):
    _significance_queries(*_pair)


@_query("lineage_compare__supp_year")
def lineage_compare(spark, sf_dir):
    x, r = mined(spark, sf_dir, "supp_year"), merged(spark, sf_dir, "supp_year")
    cats = significance.categories(spark, sf_dir, "nation")
    roots = lineage.leaves(r.lineage, r.clusters)
    return lineage.compare(roots, r.members, x.members, cats, ranked_matrix(spark, sf_dir, "supp_year"))


# --- experiments --------------------------------------------------------------------------------------


def _inputs(spark, sf_dir, name: str) -> tuple[strict.Mined, DataFrame]:
    if name == "planted":
        return planted_mined(spark), planted_matrix(spark)
    return mined(spark, sf_dir, name), ranked_matrix(spark, sf_dir, name)


for _name in ("supp_year", "supp_month", "emb8"):

    @_query(f"threshold_sweep__{_name}")
    def threshold_sweep(spark, sf_dir, name=_name):
        return experiments.sweep(*_inputs(spark, sf_dir, name)).drop(*experiments.SECONDS)


for _name in ("supp_year", "supp_month", "planted"):

    @_query(f"levels_and_prefilter__{_name}")
    def levels_and_prefilter(spark, sf_dir, name=_name):
        return experiments.sweep(*_inputs(spark, sf_dir, name), ["0.6"], ["0.2"], levels=range(7), prefilter=[True, False]).drop(*experiments.SECONDS)

    @_query(f"survivors__{_name}")
    def survivors(spark, sf_dir, name=_name):
        x, m = _inputs(spark, sf_dir, name)
        flat, deep = greedy.by_component(x, m), greedy.hierarchy(x, m, levels=6)
        return cost.survivors(deep.metrics, flat.metrics)


for _name in ("supp_month", "planted"):

    @_query(f"stop_groups__{_name}")
    def stop_groups(spark, sf_dir, name=_name):
        return experiments.sweep(*_inputs(spark, sf_dir, name), ["0.6"], ["0.2"], levels=[6], stop_groups=[4, 2, 1]).drop(*experiments.SECONDS)


for _name in ("supp_year", "supp_month"):

    @_query(f"partitions__{_name}")
    def partitions(spark, sf_dir, name=_name):
        return experiments.sweep(*_inputs(spark, sf_dir, name), ["0.6"], ["0.2"], levels=[4], partition=["fifo", "hash", "shuffled"]).drop(*experiments.SECONDS)

    @_query(f"earlier_miner__{_name}")
    def earlier_miner(spark, sf_dir, name=_name):
        """The earlier miner, which groups near values first and leaves clusters unordered, beside this one."""
        m, s = ranked_matrix(spark, sf_dir, name), SETTINGS[name]
        plain = _as_doubles(matrix(spark, sf_dir, name))
        return experiments.earlier(plain, m, mined(spark, sf_dir, name), least_objects(m, s), s.l_min, eps=2500.0)


@_query("basic_cost__supp_month")
def basic_cost(spark, sf_dir):
    x, m = _inputs(spark, sf_dir, "supp_month")
    s = SETTINGS["supp_month"]
    return cost.predicted_and_counted(greedy.hierarchy(x, m).metrics, least_objects(m, s), s.l_min)


@_query("greedy_mutual_best__supp_year")
def mutual_best(spark, sf_dir):
    return greedy.distributed(*_inputs(spark, sf_dir, "supp_year"), mode="mutual_best").clusters


#: The flat greedy result by other routes equals the kernel's: what each has that the other lacks.
_NONE = "select ''::varchar ord, 0::bigint n_objects, 0::bigint n_core, 0::bigint times where false"


def _difference(one: DataFrame, other: DataFrame, name: str) -> DataFrame:
    sides = [df.select(_named(name), "n_objects", "n_core", F.lit(k).alias("side")) for df, k in ((one, 1), (other, -1))]
    return sides[0].unionByName(sides[1]).groupBy("ord", "n_objects", "n_core").agg(F.sum("side").cast("bigint").alias("times")).where("times <> 0")


for _name in ("supp_year", "supp_month"):

    @_query(f"greedy_by_component__{_name}")
    def by_component(spark, sf_dir, name=_name):
        return greedy.by_component(*_inputs(spark, sf_dir, name)).clusters.select(_named(name), "n_objects", "n_core")

    @_query(f"greedy_by_component_differs__{_name}", _NONE)
    def by_component_differs(spark, sf_dir, name=_name):
        return _difference(greedy.by_component(*_inputs(spark, sf_dir, name)).clusters, merged(spark, sf_dir, name).clusters, name)


@_query("greedy_distributed__supp_year")
def greedy_distributed(spark, sf_dir):
    return greedy.distributed(*_inputs(spark, sf_dir, "supp_year")).clusters.select(_named("supp_year"), "n_objects", "n_core")


# --- a planted matrix of the published size -----------------------------------------------------------


def planted_rows(spark) -> DataFrame:
    """799 objects by 18 attributes: normal values, 8 hidden clusters on 8 attributes over nine tenths of the objects, and noise."""
    return _once(spark, ("planted", "rows"), lambda: save(synth.literal(spark)))


def planted_matrix(spark) -> DataFrame:
    return _once(spark, ("planted", "ranks"), lambda: save(normalise(planted_rows(spark).select("object_id", "vals"))))


def planted_mined(spark) -> strict.Mined:
    """With the published thresholds: 60 objects, 5 attributes."""
    return _once(spark, ("planted", "mined"), lambda: strict.mine(planted_matrix(spark), 60, 5, strategy="bitwords"))


@_query("strict_closed__planted")
def planted_closed(spark, sf_dir):
    return planted_mined(spark).clusters


def _planted_models(spark) -> dict[str, greedy.Merged | strict.Mined]:
    x, m = planted_mined(spark), planted_matrix(spark)
    basic = _once(spark, ("planted", "basic"), lambda: greedy.run(x, m))
    deep = _once(spark, ("planted", "deep"), lambda: greedy.hierarchy(x, m, levels=6))
    return {"strict": x, "basic": basic, "hierarchical": deep}


def _planted_fisher(spark, model: str) -> DataFrame:
    found = lambda: save(significance.fisher(_planted_models(spark)[model].members, synth.tags(planted_rows(spark)), planted_matrix(spark)))
    return _once(spark, ("planted", "fisher", model), found)


@_query("strong_distribution__planted")
def strong_planted(spark, sf_dir):
    """Clusters by strong categories (p at most 1e-9) and how many have more than six, for the strict, flat and hierarchical result."""
    parts = []
    for model, r in _planted_models(spark).items():
        counts = significance.strong(_planted_fisher(spark, model), r.clusters)
        parts.append(significance.distribution(counts).withColumn("model", F.lit(model)))
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@_query("lineage_compare__planted")
def lineage_planted(spark, sf_dir):
    """The merged cluster with the most leaves and its strict leaves, category by category, at the published cut-off."""
    models = _planted_models(spark)
    r = models["basic"]
    every = save(lineage.leaves(r.lineage, r.clusters))
    most = every.groupBy("root").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "root").limit(1).select("root")
    roots = save(every.join(most, "root", "left_semi"))
    root_members = r.members.join(roots.select(F.col("root").alias("seq")).distinct(), "seq", "left_semi")
    leaf_members = models["strict"].members.join(roots.select(F.col("leaf").alias("seq")), "seq", "left_semi")
    done = lineage.compare(roots, root_members, leaf_members, synth.tags(planted_rows(spark)), planted_matrix(spark))
    return done.withColumn("strong", F.col("log10_p") <= -9)


@_query("quality_gap__planted")
def quality_gap(spark, sf_dir):
    """Per cluster of the hierarchical result the likest one of the flat result, by objects and by orders."""
    models = _planted_models(spark)
    return experiments.quality_gap(models["hierarchical"], models["basic"])


@_query("planted_recovery__supp_month")
def planted_recovery(spark, sf_dir):
    table = matrix(spark, sf_dir, "supp_month")
    planted = save(synth.plant(table, 3, 0.45, 6, len(ATTRS["supp_month"])))
    return _recovery(planted, [1e8, 1e9, 4e9, 1e10], lambda m: max(2, m.count() // 14), 4)


@_query("planted_recovery__emb18")
def planted_recovery_emb(spark, sf_dir):
    planted = save(synth.plant(matrix(spark, sf_dir, "emb18"), 4, 0.6, 7, 18))
    return _recovery(planted, [1e-5, 1e-4, 4e-4, 1e-3], lambda m: max(2, m.count() // 14), 5)


def _recovery(planted: DataFrame, variances: list[float], least, l_min: int) -> DataFrame:
    """How well the strict and the tolerant result recover what was planted, as noise grows."""
    parts = []
    for variance in variances:
        m = save(normalise(synth.add_noise(planted.select("object_id", "vals"), variance, 1)))
        x = strict.mine(m, least(m), l_min, strategy="bitwords")
        r = greedy.hierarchy(x, m, levels=3)
        for kind, who, what in (("strict", x.members, x.clusters), ("tolerant", r.members, r.clusters)):
            parts.append(experiments.recovery(who, what, planted).withColumn("model", F.lit(kind)).withColumn("variance", F.lit(variance)))
    return reduce(DataFrame.unionByName, parts)
