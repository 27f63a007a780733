"""Relational operators around rule work, one query each."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rulediv.operators import blocking, relational
from rulediv.sources.planted import base, relation, relation_sql

QUERIES, ORACLES = {}, {}


def _sql(name, oracle):
    """Registers a query with its SQL."""

    def put(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return put


def _t(s, d, *names):
    return [base(s, d, n) for n in names]


@_sql("q_scan_project_filter", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'")
def _(s, d):
    return base(s, d, "lineitem").where("l_quantity > 45 AND l_returnflag = 'R'").select("l_orderkey", "l_quantity")


@_sql("q_six_operators", "SELECT count(*) FILTER (o_totalprice = 1000) AS eq, count(*) FILTER (o_totalprice <> 1000) AS ne, count(*) FILTER (o_totalprice < 1000) AS lt, count(*) FILTER (o_totalprice <= 1000) AS le, count(*) FILTER (o_totalprice > 1000) AS gt, count(*) FILTER (o_totalprice >= 1000) AS ge FROM orders")
def _(s, d):
    p = F.col("o_totalprice")
    return base(s, d, "orders").agg(*(F.count_if(c).alias(n) for n, c in (("eq", p == 1000), ("ne", p != 1000), ("lt", p < 1000), ("le", p <= 1000), ("gt", p > 1000), ("ge", p >= 1000))))


@_sql("q_between_in_like", "SELECT p_partkey FROM part WHERE p_size BETWEEN 10 AND 20 AND p_brand IN ('Brand#1', 'Brand#2', 'Brand#11', 'Brand#12') AND p_name LIKE '%a%' AND regexp_matches(p_name, '^[a-m]')")
def _(s, d):
    return base(s, d, "part").where(F.col("p_size").between(10, 20) & F.col("p_brand").isin("Brand#1", "Brand#2", "Brand#11", "Brand#12") & F.col("p_name").like("%a%") & F.col("p_name").rlike("^[a-m]")).select("p_partkey")


_join = "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL"


@_sql("q_hash_join", _join)
def _(s, d):
    o, c = _t(s, d, "orders", "customer")
    return o.join(c.hint("shuffle_hash"), o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@_sql("q_sort_merge_join", "SELECT o_orderstatus, count(*) AS n, max(l_quantity) AS most FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")
def _(s, d):
    l, o = _t(s, d, "lineitem", "orders")
    return l.join(o.hint("merge"), l.l_orderkey == o.o_orderkey).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.max("l_quantity").alias("most"))


@_sql("q_broadcast_join", "SELECT r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def _(s, d):
    c, n, r = _t(s, d, "customer", "nation", "region")
    # nation and region have 25 and 5 rows at every scale
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


@_sql("q_salted_join", _join)
def _(s, d):
    o, c = _t(s, d, "orders", "customer")
    return relational.salted_join(o.select(F.col("o_custkey").alias("k"), "o_orderkey"), c.select(F.col("c_custkey").alias("k"), "c_mktsegment"), "k").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@_sql("q_theta_join", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal")
def _(s, d):
    x = base(s, d, "supplier")
    return x.alias("a").join(x.alias("b"), (F.col("a.s_nationkey") == F.col("b.s_nationkey")) & (F.col("a.s_acctbal") < F.col("b.s_acctbal"))).select(F.col("a.s_suppkey").alias("a"), F.col("b.s_suppkey").alias("b"))


@_sql("q_nested_loop_join", "SELECT r_name, n_name FROM region, nation WHERE r_regionkey < n_regionkey")
def _(s, d):
    r, n = _t(s, d, "region", "nation")
    return r.crossJoin(n).where("r_regionkey < n_regionkey").select("r_name", "n_name")


@_sql("q_range_join", "SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a, part b WHERE abs(a.p_retailprice - b.p_retailprice) <= 0.5 AND a.p_partkey < b.p_partkey AND a.p_size = b.p_size")
def _(s, d):
    p = base(s, d, "part")
    left = p.select(F.col("p_partkey").alias("a"), F.col("p_retailprice").alias("x"), F.col("p_size").alias("sa"))
    right = p.select(F.col("p_partkey").alias("b"), F.col("p_retailprice").alias("y"), F.col("p_size").alias("sb"))
    return relational.band_join(left, right, "x", "y", 0.5).where("a < b AND sa = sb").select("a", "b")


@_sql("q_interval_join", "SELECT w.start AS start, count(*) AS n FROM events e JOIN (SELECT DISTINCT date_trunc('hour', ts) AS start FROM events WHERE event_type = 'error') w ON e.ts >= w.start AND e.ts < w.start + INTERVAL 1 HOUR GROUP BY ALL")
def _(s, d):
    e = base(s, d, "events")
    spans = e.where("event_type = 'error'").select(F.date_trunc("hour", "ts").alias("start")).distinct().withColumn("end", F.expr("start + interval 1 hour"))
    return relational.interval_join(e.select("ts"), spans, "ts", "start", "end", 3600).groupBy("start").agg(F.count(F.lit(1)).alias("n"))


@_sql("q_asof_join", "SELECT l.event_id, (SELECT arg_max(r.value, (r.ts, r.event_id)) FROM events r WHERE r.event_type = 'view' AND r.user_id = l.user_id AND r.ts <= l.ts) AS last_view FROM events l WHERE l.event_type = 'purchase'")
def _(s, d):
    e = base(s, d, "events")
    return relational.asof_join(e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), e.where("event_type = 'view'"), ["user_id"], "ts", "value", "event_id", "last_view").select("event_id", "last_view")


for _n, _how, _op in (("q_semi_join", "left_semi", "EXISTS"), ("q_anti_join", "left_anti", "NOT EXISTS")):
    QUERIES[_n] = lambda s, d, how=_how: base(s, d, "customer").join(base(s, d, "orders").where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), how).select("c_custkey")
    ORACLES[_n] = f"SELECT c_custkey FROM customer WHERE {_op} (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')"


@_sql("q_left_join_labels", "SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def _(s, d):
    return base(s, d, "documents").select("doc_id").join(base(s, d, "labels"), "doc_id", "left").select("doc_id", "quality")


@_sql("q_hash_agg", "SELECT l_returnflag, l_linestatus, count(*) AS n, min(l_shipdate) AS first_ship, round(avg(l_quantity), 6) AS q FROM lineitem GROUP BY ALL")
def _(s, d):
    return base(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.min("l_shipdate").alias("first_ship"), F.round(F.avg("l_quantity"), 6).alias("q"))


@_sql("q_distinct_agg", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY ALL")
def _(s, d):
    return base(s, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


@_sql("q_approx_distinct", None)
def _(s, d):
    return base(s, d, "events").agg(F.approx_count_distinct("user_id", 0.02).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("sketch"))


@_sql("q_grouping_sets", f"SELECT nation, segment, count(*) AS n FROM ({relation_sql('profile')}) GROUP BY GROUPING SETS ((nation, segment), (nation), (segment), ())")
def _(s, d):
    return relation(s, d, "profile").groupingSets([["nation", "segment"], ["nation"], ["segment"], []], "nation", "segment").agg(F.count(F.lit(1)).alias("n"))


@_sql("q_cube", "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)")
def _(s, d):
    return base(s, d, "part").cube("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n"))


@_sql("q_rollup", "SELECT r_name, n_name, count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def _(s, d):
    n, r = _t(s, d, "nation", "region")
    return n.join(r, n.n_regionkey == r.r_regionkey).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@_sql("q_pivot_contingency", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY ALL")
def _(s, d):
    return base(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).fillna(0)


@_sql("q_corr_numeric", "SELECT round(corr(l_quantity, l_extendedprice), 6) AS a, round(corr(l_discount, l_tax), 6) AS b FROM lineitem")
def _(s, d):
    return base(s, d, "lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("a"), F.round(F.corr("l_discount", "l_tax"), 6).alias("b"))


@_sql("q_window_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return base(s, d, "orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"))


@_sql("q_window_running", f"SELECT tid, count(*) OVER (PARTITION BY brand ORDER BY psize RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS near FROM ({relation_sql('parts')})")
def _(s, d):
    return relation(s, d, "parts").select("tid", F.count(F.lit(1)).over(Window.partitionBy("brand").orderBy("psize").rangeBetween(-5, 0)).alias("near"))


@_sql("q_window_lag_lead", "SELECT conv_id, turn, lag(role) OVER w AS before, lead(role) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
def _(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return base(s, d, "conversations").select("conv_id", "turn", F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"))


@_sql("q_window_ntile_percent", "SELECT c_custkey, CAST(ntile(4) OVER w AS BIGINT) AS q, round(percent_rank() OVER w, 6) AS p FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
def _(s, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return base(s, d, "customer").select("c_custkey", F.ntile(4).over(w).cast("long").alias("q"), F.round(F.percent_rank().over(w), 6).alias("p"))


@_sql("q_topk_limit", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def _(s, d):
    return base(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")


@_sql("q_topk_per_group", "SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS rn FROM part) WHERE rn <= 3")
def _(s, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return base(s, d, "part").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("p_brand", "p_partkey")


_A, _B = "SELECT c_nationkey AS k FROM customer WHERE c_acctbal > 5000", "SELECT s_nationkey AS k FROM supplier WHERE s_acctbal > 3000"
for _n, _word, _do in (("q_union", "UNION", lambda a, b: a.union(b).distinct()), ("q_union_all", "UNION ALL", lambda a, b: a.union(b)), ("q_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("q_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("q_except", "EXCEPT", lambda a, b: a.subtract(b)), ("q_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):
    QUERIES[_n] = lambda s, d, do=_do: do(base(s, d, "customer").where("c_acctbal > 5000").select(F.col("c_nationkey").alias("k")), base(s, d, "supplier").where("s_acctbal > 3000").select(F.col("s_nationkey").alias("k")))
    ORACLES[_n] = f"{_A} {_word} {_B}"


@_sql("q_string_functions", "SELECT p_partkey, upper(split_part(p_name, ' ', 1)) AS adj, substring(p_type, 1, 3) AS short, levenshtein(split_part(p_name, ' ', 1), split_part(p_name, ' ', 2)) AS dist, length(trim(p_name)) AS n FROM part")
def _(s, d):
    words = F.split("p_name", " ")
    return base(s, d, "part").select("p_partkey", F.upper(words[0]).alias("adj"), F.substring("p_type", 1, 3).alias("short"), F.levenshtein(words[0], words[1]).cast("long").alias("dist"), F.length(F.trim("p_name")).cast("long").alias("n"))


@_sql("q_date_functions", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def _(s, d):
    return base(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.datediff("o_orderdate", F.lit("1990-01-01")).cast("long").alias("days"))


@_sql("q_math_functions", "SELECT p_partkey, CAST(floor(p_retailprice / 7) AS BIGINT) AS f, p_partkey % 7 AS r, round(sqrt(p_retailprice), 4) AS q, abs(p_size - 25) AS a FROM part")
def _(s, d):
    return base(s, d, "part").select("p_partkey", F.floor(F.col("p_retailprice") / 7).alias("f"), F.pmod("p_partkey", F.lit(7)).alias("r"), F.round(F.sqrt("p_retailprice"), 4).alias("q"), F.abs(F.col("p_size") - 25).alias("a"))


@_sql("q_array_functions", "SELECT doc_id, len(list_distinct(w)) AS words, len(list_intersect(w, ['the', 'of', 'and'])) AS stops FROM (SELECT doc_id, string_split(lower(text), ' ') AS w FROM documents)")
def _(s, d):
    w = F.split(F.lower("text"), " ")
    return base(s, d, "documents").select("doc_id", F.size(F.array_distinct(w)).cast("long").alias("words"), F.size(F.array_intersect(w, F.array(F.lit("the"), F.lit("of"), F.lit("and")))).cast("long").alias("stops"))


@_sql("q_map_functions", "SELECT n_nationkey, map([n_name], [n_regionkey])[n_name] AS v FROM nation")
def _(s, d):
    return base(s, d, "nation").select("n_nationkey", F.element_at(F.map_from_arrays(F.array("n_name"), F.array("n_regionkey")), F.col("n_name")).alias("v"))


@_sql("q_json_extract", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(s, d):
    return base(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@_sql("q_html_regex", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS html_lang FROM pages")
def _(s, d):
    return base(s, d, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"), F.regexp_extract("html", 'lang="([a-z]+)"', 1).alias("html_lang"))


_words = "list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda w: w <> '')"


@_sql("q_text_jaccard", f"""WITH w AS (SELECT doc_id AS id, {_words} AS w FROM documents), sh AS (SELECT DISTINCT id, unnest(list_transform(range(1, greatest(len(w) - 2, 0) + 1), lambda i: array_to_string(w[i:i+2], ' '))) AS sh FROM w),
n AS (SELECT id, count(*) AS n FROM sh GROUP BY id), b AS (SELECT a.id AS tid_t, b.id AS tid_s, count(*) AS c FROM sh a JOIN sh b ON a.sh = b.sh AND a.id < b.id GROUP BY ALL)
SELECT tid_t, tid_s, round(c / (x.n + y.n - c)::DOUBLE, 6) AS score FROM b JOIN n x ON x.id = tid_t JOIN n y ON y.id = tid_s WHERE round(c / (x.n + y.n - c)::DOUBLE, 6) >= 0.5""")
def _(s, d):
    return blocking.jaccard_pairs(base(s, d, "documents"), "doc_id", F.col("text"), 0.5)


@_sql("q_minhash_pairs", None)
def _(s, d):
    return blocking.minhash_pairs(base(s, d, "documents"), "doc_id", F.col("text"), 0.5)


@_sql("q_vector_cosine", "SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 4) AS c FROM embeddings a, embeddings b WHERE a.label = b.label AND a.vec_id < b.vec_id")
def _(s, d):
    pairs = blocking.cosines(base(s, d, "embeddings"), "vec_id", "embedding", within="label")
    return pairs.select("a", "b", F.round("c", 4).alias("c"))


@_sql("q_contamination", "SELECT doc_id, item_id FROM documents d, benchmark b WHERE contains(d.text, b.text)")
def _(s, d):
    # The benchmark is a fixed set of at most some hundred items.
    return base(s, d, "documents").alias("d").join(F.broadcast(base(s, d, "benchmark").alias("b")), F.contains(F.col("d.text"), F.col("b.text"))).select("doc_id", "item_id")


@_sql("q_mode_majority", f"SELECT nation, arg_min(region, (-n, region)) AS top FROM (SELECT nation, region, count(*) AS n FROM ({relation_sql('profile')}) GROUP BY ALL) GROUP BY nation")
def _(s, d):
    counted = relation(s, d, "profile").groupBy("nation", "region").agg(F.count(F.lit(1)).alias("n"))
    return counted.groupBy("nation").agg(F.min(F.struct((-F.col("n")).alias("n"), "region"))["region"].alias("top"))


@_sql("q_udf_model", "SELECT p_partkey, round(1 - levenshtein(split_part(p_name, ' ', 1), split_part(p_name, ' ', 2)) / greatest(length(split_part(p_name, ' ', 1)), length(split_part(p_name, ' ', 2)))::DOUBLE, 6) AS ratio FROM part")
def _(s, d):
    @F.pandas_udf("double")
    def ratio(names: pd.Series) -> pd.Series:
        def one(name):
            a, _, b = name.partition(" ")
            row = list(range(len(b) + 1))
            for i, x in enumerate(a, 1):
                row, last = [i], row
                for j, y in enumerate(b, 1):
                    row.append(min(row[-1] + 1, last[j] + 1, last[j - 1] + (x != y)))
            return round(1 - row[-1] / max(len(a), len(b)), 6)

        return names.map({n: one(n) for n in names.unique()})

    return base(s, d, "part").select("p_partkey", ratio("p_name").alias("ratio"))


@_sql("q_udaf", "SELECT p_brand, round(quantile_cont(p_retailprice, 0.5), 4) AS mid FROM part GROUP BY p_brand")
def _(s, d):
    @F.pandas_udf("double")
    def median(v: pd.Series) -> float:
        return round(float(v.median()), 4)

    return base(s, d, "part").groupBy("p_brand").agg(median("p_retailprice").alias("mid"))


_mask = "CAST(CASE WHEN p_size > 25 THEN 1 ELSE 0 END + CASE WHEN p_retailprice > 1500 THEN 2 ELSE 0 END + CASE WHEN p_name LIKE '%a%' THEN 4 ELSE 0 END AS BIGINT)"


@_sql("q_udtf_expand", f"SELECT b.mask AS mask, b.mask | (1 << i) AS child FROM (SELECT DISTINCT {_mask} AS mask FROM part) b, range(4) r(i) WHERE (1 << i) > b.mask")
def _(s, d):
    from pyspark.sql.functions import udtf

    @udtf(returnType="child: long")
    class Children:
        """Bodies with one later predicate, as masks."""

        def eval(self, mask: int, size: int):
            for i in range(size):
                if 1 << i > mask:
                    yield (mask | 1 << i,)

    s.udtf.register("rule_children", Children)
    # The sets of predicates that some part satisfies.
    return s.sql(f"SELECT mask, child FROM (SELECT DISTINCT {_mask} AS mask FROM {{part}}), LATERAL rule_children(mask, 4)", part=base(s, d, "part"))
