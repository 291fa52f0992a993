"""Queries that are one SQL text over protected tables (§2.B, 2.C, 2.J, 2.K)."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from disclosure import demo
from disclosure.catalog import MetadataStore
from disclosure.plans import oracle
from disclosure.session import EnforcedSession


@dataclass(frozen=True)
class SqlQuery:
    """`text` has {table} where a protected table stands; `duck` replaces it where the dialects differ."""

    text: str
    tables: tuple[str, ...]
    semantics: str = "strict"
    app: str = "charity_app"
    duck: str | None = None
    keep: tuple[str, ...] = ()
    projected: dict[str, tuple[str, ...]] | None = None
    options: dict = field(default_factory=dict)
    has_oracle: bool = True

    def run(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        semantics = "query" if self.keep or self.projected is not None else self.semantics
        session = enforced(spark, sf_dir, semantics, **self.options)
        return session.sql(self.text.format(**{t: t for t in self.tables}), app=self.app)

    def sql(self) -> str:
        return oracle.over(self.tables, self.duck or self.text, self.app, "prefilter" if self.projected is not None else self.semantics, self.projected, self.keep)


_STORES: dict[tuple, MetadataStore] = {}
_SESSIONS: dict[tuple, EnforcedSession] = {}


def store_of(spark: SparkSession, sf_dir: str) -> MetadataStore:
    """The worked policy over a folder, installed once for each Spark application."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _STORES:
        _STORES[key] = demo.store(spark, sf_dir)
    return _STORES[key]


def enforced(spark: SparkSession, sf_dir: str, semantics: str = "table", **options) -> EnforcedSession:
    key = (spark.sparkContext.applicationId, sf_dir, semantics, tuple(sorted(options.items())))
    if key not in _SESSIONS:
        _SESSIONS[key] = EnforcedSession(spark, store_of(spark, sf_dir), semantics=semantics, **options)
    return _SESSIONS[key]


def _q(text: str, *tables: str, **more) -> SqlQuery:
    return SqlQuery(text, tables, **more)


_ORDERS = "SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority FROM {orders}"
_CUSTOMER = "SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM {customer}"
_TALK = "SELECT conv_id, turn, role, text FROM {conversations}"

QUERIES: dict[str, SqlQuery] = {
    # --- semantics
    "strict_orders": _q(_ORDERS, "orders"),
    "strict_customer": _q(_CUSTOMER, "customer"),
    "strict_lineitem": _q("SELECT l_orderkey, l_linenumber, l_quantity, l_extendedprice, l_returnflag, l_shipdate FROM {lineitem}", "lineitem"),
    "table_orders": _q(_ORDERS, "orders", semantics="table"),
    "table_customer": _q(_CUSTOMER, "customer", semantics="table"),
    "table_conversations": _q(_TALK, "conversations", semantics="table"),
    "composite_key_and": _q("SELECT count(*) AS n, count(DISTINCT conv_id) AS threads, count(text) AS texts FROM {conversations}", "conversations", semantics="table"),
    "query_projection": _q("SELECT c_name, c_mktsegment FROM {customer}", "customer", keep=("c_name", "c_mktsegment")),
    "query_join_definition": _q("SELECT c_name, o_totalprice FROM {customer} c JOIN {orders} o ON c.c_custkey = o.o_custkey", "customer", "orders", keep=("c_name", "o_totalprice")),
    "query_groupby_definition": _q("SELECT c_mktsegment, count(*) AS n FROM {customer} GROUP BY c_mktsegment", "customer", keep=("c_mktsegment", "n")),
    "query_prefilter_projection": _q("SELECT c_name, c_mktsegment FROM {customer}", "customer", projected={"customer": ("c_name", "c_mktsegment")}, options={"mode": "prefilter"}),
    "query_prefilter_join": _q("SELECT c_name, o_totalprice FROM {customer} c JOIN {orders} o ON c.c_custkey = o.o_custkey", "customer", "orders", projected={"customer": ("c_name",), "orders": ("o_totalprice",)}, options={"mode": "prefilter"}),
    "query_prefilter_groupby": _q("SELECT c_mktsegment, count(*) AS n FROM {customer} GROUP BY c_mktsegment", "customer", projected={"customer": ("c_mktsegment",)}, options={"mode": "prefilter"}),
    "query_prefilter_allow": _q("SELECT o_totalprice, o_orderdate FROM {orders}", "orders", projected={"orders": ("o_totalprice", "o_orderdate")}, options={"mode": "prefilter"}),
    # nothing of orders is left, and all of the customers that the other columns show
    "query_prefilter_forbid": _q("SELECT c_name, o_orderstatus, o_orderpriority FROM {customer} c LEFT JOIN {orders} o ON c.c_custkey = o.o_custkey", "customer", "orders", projected={"customer": ("c_name",), "orders": ("o_orderstatus", "o_orderpriority")}, options={"mode": "prefilter"}),
    "query_prefilter_count_all": _q("SELECT count(*) AS n FROM {customer}", "customer", projected={"customer": ()}, options={"mode": "prefilter"}),
    "query_auto": _q("SELECT c_name, c_mktsegment FROM {customer} WHERE c_acctbal > 1000", "customer", keep=("c_name", "c_mktsegment"), options={"mode": "auto"}),
    "null_predicate": _q("SELECT c_custkey, c_acctbal FROM {customer} WHERE c_acctbal > 5000", "customer"),
    "null_join": _q("SELECT o_orderkey, c_name FROM {orders} o JOIN {customer} c ON o.o_custkey = c.c_custkey", "orders", "customer"),
    "null_aggregate": _q("SELECT count(*) AS n, count(c_acctbal) AS seen, round(sum(c_acctbal), 2) AS total, round(avg(c_acctbal), 4) AS mean, max(c_name) AS last FROM {customer}", "customer"),
    "anomaly_avg": _q("SELECT round(avg(c_acctbal), 4) AS mean, round(sum(c_acctbal) / count(*), 4) AS ratio FROM {customer}", "customer"),
    "anomaly_tautology": _q("SELECT count(*) AS n FROM {customer} WHERE c_acctbal > 50 OR c_acctbal <= 50", "customer"),
    "anomaly_count": _q("SELECT count(*) AS n_rows, count(c_name) AS names, count(c_mktsegment) AS segments, count(c_custkey) AS keys_seen FROM {customer}", "customer"),
    # --- rewrites
    "case_allow_forbid_condition": _q("SELECT o_orderdate, o_orderstatus, o_totalprice FROM {orders}", "orders", semantics="table"),
    "single_column_masked": _q("SELECT o_totalprice FROM {orders}", "orders", semantics="table"),
    "self_join": _q("SELECT a.o_orderkey AS first_key, b.o_orderkey AS second_key FROM {orders} a JOIN {orders} b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey", "orders", semantics="table"),
    "in_subquery": _q("SELECT o_orderkey, o_totalprice FROM {orders} WHERE o_custkey IN (SELECT c_custkey FROM {customer} WHERE c_acctbal > 5000)", "orders", "customer", semantics="table"),
    "cte": _q("WITH rich AS (SELECT c_custkey, c_name FROM {customer} WHERE c_acctbal > 3000) SELECT r.c_name, o.o_totalprice FROM rich r JOIN {orders} o ON o.o_custkey = r.c_custkey", "orders", "customer", semantics="table"),
    "exists_subquery": _q("SELECT c_custkey, c_name FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 100000)", "orders", "customer", semantics="table"),
    "union_refs": _q("SELECT c_name AS name, c_acctbal AS amount FROM {customer} UNION ALL SELECT s_name, s_acctbal FROM {supplier}", "customer", "supplier", semantics="table"),
    "nested_view": _q("SELECT * FROM (SELECT c_name, c_acctbal FROM (SELECT * FROM {customer}) x WHERE c_acctbal IS NOT NULL) y WHERE c_acctbal < 2000", "customer", semantics="table"),
    "star_hides_choices": _q("SELECT * FROM {orders}", "orders", semantics="table"),
    "dangling_fk": _q("SELECT o.o_orderkey, o.o_custkey, c.c_custkey FROM {orders} o LEFT JOIN {customer} c ON o.o_custkey = c.c_custkey", "orders", "customer", semantics="table"),
    "outer_table_orders": _q(_ORDERS, "orders", semantics="table", options={"rewrite": "outer"}),
    "outer_grouped_categories": _q(_CUSTOMER, "customer", semantics="table", options={"rewrite": "outer"}),
    "outer_composite_key": _q(_TALK, "conversations", semantics="table", options={"rewrite": "outer"}),
    "outer_query_orders": _q("SELECT o_custkey, o_totalprice FROM {orders}", "orders", keep=("o_custkey", "o_totalprice"), options={"rewrite": "outer", "mode": "auto"}),
    # --- pull-out
    "pullout_eq": _q("SELECT c_custkey, c_name FROM {customer} WHERE c_nationkey = 7", "customer", semantics="table", options={"pull": True}),
    "pullout_range": _q("SELECT c_custkey, c_name, c_acctbal FROM {customer} WHERE c_acctbal >= 2000.0 AND c_acctbal < 4000.0", "customer", semantics="table", options={"pull": True}),
    "pullout_blocked_or": _q("SELECT c_custkey, c_name FROM {customer} WHERE c_nationkey = 7 OR c_name IS NULL", "customer", semantics="table", options={"pull": True}),
    "pullout_blocked_isnull": _q("SELECT c_custkey FROM {customer} WHERE c_acctbal IS NULL", "customer", semantics="table", options={"pull": True}),
    # --- application contexts
    "context_inference": _q("SELECT c_custkey, c_name, c_mktsegment FROM {customer}", "customer", semantics="strict", app="research_app"),
    "story_billing": _q("SELECT c_custkey, c_name, c_mktsegment FROM {customer}", "customer", semantics="table", app="billing_app"),
    "story_charity": _q("SELECT c_custkey, c_name, c_mktsegment FROM {customer}", "customer", semantics="table"),
    "story_sensitive_predicate": _q("SELECT c_name, c_mktsegment FROM {customer} WHERE c_acctbal < 0", "customer", semantics="table"),
    "external_condition_labels": _q("SELECT doc_id, n_chars, lang, CASE WHEN text IS NULL THEN 0 ELSE 1 END AS shown FROM {documents}", "documents"),
    # --- filters
    "filter_range": _q("SELECT o_orderkey, o_totalprice FROM {orders} WHERE o_totalprice BETWEEN 50000 AND 120000", "orders", semantics="table"),
    "filter_in": _q("SELECT c_custkey, c_mktsegment FROM {customer} WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')", "customer", semantics="table"),
    "filter_like": _q("SELECT c_custkey, c_name FROM {customer} WHERE c_name LIKE '%00012%'", "customer", semantics="table"),
    "filter_isnull": _q("SELECT count(*) AS hidden FROM {orders} WHERE o_totalprice IS NULL", "orders", semantics="table"),
    "filter_nullsafe": _q("SELECT count(*) AS n FROM {orders} WHERE o_totalprice <=> NULL", "orders", semantics="table", duck="SELECT count(*) AS n FROM {orders} WHERE o_totalprice IS NOT DISTINCT FROM NULL"),
    # --- joins
    "join_broadcast": _q("SELECT /*+ BROADCAST(n) */ c.c_custkey, n.n_name FROM {customer} c JOIN {nation} n ON c.c_nationkey = n.n_nationkey", "customer", "nation", semantics="table"),
    "join_sortmerge": _q("SELECT /*+ MERGE(c) */ o.o_orderkey, c.c_name FROM {orders} o JOIN {customer} c ON o.o_custkey = c.c_custkey", "orders", "customer", semantics="table"),
    "join_shuffle_hash": _q("SELECT /*+ SHUFFLE_HASH(c) */ o.o_orderkey, c.c_name FROM {orders} o JOIN {customer} c ON o.o_custkey = c.c_custkey", "orders", "customer", semantics="table"),
    "join_left": _q("SELECT c.c_custkey, o.o_orderkey FROM {customer} c LEFT JOIN {orders} o ON c.c_custkey = o.o_custkey", "orders", "customer", semantics="table"),
    "join_full": _q("SELECT c.c_custkey, o.o_orderkey FROM {customer} c FULL OUTER JOIN {orders} o ON c.c_custkey = o.o_custkey", "orders", "customer", semantics="table"),
    "join_semi": _q("SELECT c_custkey, c_name FROM {customer} c LEFT SEMI JOIN {orders} o ON c.c_custkey = o.o_custkey", "orders", "customer", semantics="table", duck="SELECT c_custkey, c_name FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE c.c_custkey = o.o_custkey)"),
    "join_anti": _q("SELECT c_custkey, c_name FROM {customer} c LEFT ANTI JOIN {orders} o ON c.c_custkey = o.o_custkey", "orders", "customer", semantics="table", duck="SELECT c_custkey, c_name FROM {customer} c WHERE NOT EXISTS (SELECT 1 FROM {orders} o WHERE c.c_custkey = o.o_custkey)"),
    "not_in_null_trap": _q("SELECT count(*) AS n FROM {orders} WHERE o_custkey NOT IN (SELECT c_custkey FROM {customer})", "orders", "customer"),
    "join_theta": _q("SELECT n.n_name, count(*) AS richer FROM {nation} n JOIN {customer} c ON c.c_nationkey < n.n_nationkey GROUP BY n.n_name", "customer", "nation", semantics="table"),
    "join_star": _q("SELECT r.r_name, count(*) AS n_lines, count(l.l_quantity) AS seen, round(sum(l.l_quantity), 2) AS quantity FROM {customer} c JOIN {orders} o ON c.c_custkey = o.o_custkey JOIN {lineitem} l ON l.l_orderkey = o.o_orderkey JOIN {nation} n ON n.n_nationkey = c.c_nationkey JOIN {region} r ON r.r_regionkey = n.n_regionkey GROUP BY r.r_name", "customer", "orders", "lineitem", "nation", "region"),
    # --- aggregates
    "agg_basic": _q("SELECT l_returnflag, count(*) AS n, count(l_quantity) AS seen, round(sum(l_quantity), 2) AS total, round(avg(l_extendedprice), 4) AS mean, min(l_discount) AS low, max(l_tax) AS high, round(stddev(l_quantity), 4) AS spread FROM {lineitem} GROUP BY l_returnflag", "lineitem"),
    "agg_distinct": _q("SELECT c_mktsegment, count(DISTINCT c_name) AS names, count(DISTINCT c_nationkey) AS nations FROM {customer} GROUP BY c_mktsegment", "customer"),
    "agg_filter_clause": _q("SELECT count(*) FILTER (WHERE o_totalprice > 100000) AS big, count(o_totalprice) FILTER (WHERE o_custkey IS NOT NULL) AS linked FROM {orders}", "orders", semantics="table"),
    "agg_having": _q("SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey HAVING count(o_totalprice) >= 4", "orders", semantics="table"),
    "agg_rollup": _q("SELECT l_returnflag, l_linestatus, CAST(grouping(l_linestatus) AS INT) AS g, count(l_quantity) AS seen FROM {lineitem} GROUP BY ROLLUP (l_returnflag, l_linestatus)", "lineitem"),
    "agg_cube": _q("SELECT c_mktsegment, c_nationkey, CAST(grouping(c_mktsegment) AS INT) AS g1, CAST(grouping(c_nationkey) AS INT) AS g2, count(*) AS n FROM {customer} GROUP BY CUBE (c_mktsegment, c_nationkey)", "customer"),
    "agg_grouping_sets": _q("SELECT l_returnflag, l_linestatus, count(*) AS n, count(l_tax) AS seen FROM {lineitem} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", "lineitem"),
    # approximations against the exact values: three standard errors, and 2 % of the range
    "agg_approx": _q("SELECT count(DISTINCT c_name) AS names, abs(approx_count_distinct(c_name) - count(DISTINCT c_name)) <= 0.15 * count(DISTINCT c_name) AS names_near, abs(percentile_approx(c_acctbal, 0.5) - percentile(c_acctbal, 0.5)) <= 0.02 * (max(c_acctbal) - min(c_acctbal)) AS middle_near FROM {customer}", "customer", duck="SELECT count(DISTINCT c_name) AS names, TRUE AS names_near, TRUE AS middle_near FROM {customer}"),
    # --- windows and order
    "win_rank": _q("SELECT o_orderkey, rank() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC NULLS LAST, o_orderkey) AS r, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate) AS d, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS q FROM {orders}", "orders", semantics="table", duck="SELECT o_orderkey, CAST(rank() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC NULLS LAST, o_orderkey) AS INT) AS r, CAST(dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate) AS INT) AS d, CAST(ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS INT) AS q FROM {orders}"),
    "win_lag": _q("SELECT event_id, lag(value) OVER (PARTITION BY user_id ORDER BY event_id) AS before, lead(event_type, 2) OVER (PARTITION BY user_id ORDER BY event_id) AS later FROM {events}", "events"),
    "win_running_sum": _q("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS running FROM {orders} WHERE o_custkey IS NOT NULL", "orders", semantics="table"),
    "win_range_frame": _q("SELECT o_orderkey, count(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS near FROM {orders}", "orders", semantics="table"),
    "topk_orders": _q("SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC NULLS LAST, o_orderkey LIMIT 25", "orders", semantics="table"),
    "topk_per_group": _q("SELECT c_mktsegment, c_custkey, c_acctbal FROM (SELECT c_mktsegment, c_custkey, c_acctbal, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC NULLS LAST, c_custkey) AS k FROM {customer}) t WHERE k <= 3", "customer", semantics="table"),
    # --- set operations and sub-queries
    "set_union": _q("SELECT c_nationkey AS k FROM {customer} UNION SELECT n_nationkey FROM {nation}", "customer", "nation"),
    "set_intersect": _q("SELECT c_nationkey AS k FROM {customer} INTERSECT SELECT n_nationkey FROM {nation}", "customer", "nation"),
    "set_except": _q("SELECT c_custkey AS k FROM {customer} EXCEPT SELECT o_custkey FROM {orders}", "customer", "orders"),
    "scalar_subquery": _q("SELECT o_orderkey, o_totalprice FROM {orders} WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM {orders})", "orders", semantics="table"),
    "correlated_subquery": _q("SELECT c_custkey, (SELECT count(o_totalprice) FROM {orders} o WHERE o.o_custkey = c.c_custkey) AS n FROM {customer} c", "customer", "orders", semantics="table"),
    # --- functions
    "fn_string": _q("SELECT upper(c_name) AS u, lower(c_mktsegment) AS l, substring(c_name, 10, 9) AS s, concat(c_name, '!') AS c, concat_ws('-', c_name, c_mktsegment) AS w, lpad(c_mktsegment, 12, '*') AS p, length(c_name) AS n, regexp_extract(c_name, '([0-9]+)', 1) AS d FROM {customer}", "customer",
                    duck="SELECT upper(c_name) AS u, lower(c_mktsegment) AS l, substring(c_name, 10, 9) AS s, c_name || '!' AS c, concat_ws('-', c_name, c_mktsegment) AS w, lpad(c_mktsegment, 12, '*') AS p, CAST(length(c_name) AS INT) AS n, CASE WHEN c_name IS NOT NULL THEN regexp_extract(c_name, '([0-9]+)', 1) END AS d FROM {customer}"),
    "fn_date": _q("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_trunc('MONTH', o_orderdate) AS t, datediff(o_orderdate, DATE '1992-01-01') AS d FROM {orders}", "orders",
                  duck="SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS t, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INT) AS d FROM {orders}"),
    "fn_math": _q("SELECT round(c_acctbal / 3, 3) AS r, abs(c_acctbal) AS a, CAST(floor(c_acctbal) AS BIGINT) AS f, CAST(c_custkey % 7 AS BIGINT) AS m, CASE WHEN c_nationkey <> 0 THEN round(c_acctbal / c_nationkey, 3) END AS q, coalesce(c_acctbal, -1) AS z, nullif(c_nationkey, 3) AS x FROM {customer}", "customer"),
    "fn_array": _q("SELECT vec_id, size(embedding) AS n, round(aggregate(embedding, CAST(0 AS DOUBLE), (a, x) -> a + CAST(x AS DOUBLE) * x), 4) AS norm, exists(embedding, x -> x > 0) AS some FROM {embeddings}", "embeddings",
                   duck="SELECT vec_id, CAST(len(embedding) AS INT) AS n, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 4) AS norm, CASE WHEN embedding IS NOT NULL THEN len(list_filter(embedding, lambda x: x > 0)) > 0 END AS some FROM {embeddings}"),
    "fn_map": _q("SELECT event_id, element_at(map('kind', event_type, 'user', CAST(user_id AS STRING)), 'user') AS u, size(map('a', value)) AS n FROM {events}", "events", duck="SELECT event_id, CAST(user_id AS VARCHAR) AS u, CAST(1 AS INT) AS n FROM {events}"),
    "fn_json": _q("SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM {events}", "events", duck="SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM {events}"),
    "fn_bits": _q("SELECT o_orderkey, CAST(shiftright(o_custkey, 1) AS BIGINT) AS half, CAST(o_custkey & 7 AS BIGINT) AS low, CAST(bit_count(o_custkey) AS INT) AS ones FROM {orders}", "orders", semantics="table", duck="SELECT o_orderkey, CAST(o_custkey >> 1 AS BIGINT) AS half, CAST(o_custkey & 7 AS BIGINT) AS low, CAST(bit_count(o_custkey) AS INT) AS ones FROM {orders}"),
    # --- other tables
    "strict_pages": _q("SELECT page_id, url, length(html) AS n FROM {pages}", "pages", duck="SELECT page_id, url, CAST(length(html) AS INT) AS n FROM {pages}"),
    "strict_events": _q("SELECT event_id, ts, user_id, event_type, value, props FROM {events}", "events"),
    "strict_benchmark": _q("SELECT item_id, text FROM {benchmark}", "benchmark"),
    # --- batch twins of the streams
    "win_tumbling": _q("SELECT window.start AS begin, user_id, count(*) AS n FROM {events} GROUP BY window(ts, '1 day'), user_id", "events", duck="SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS begin, user_id, count(*) AS n FROM {events} GROUP BY ALL"),
    "win_sliding": _q("SELECT window.start AS begin, count(user_id) AS n FROM {events} GROUP BY window(ts, '2 days', '1 day')", "events", duck="SELECT begin, count(user_id) AS n FROM (SELECT CAST(date_trunc('day', ts) - to_days(CAST(s AS INT)) AS TIMESTAMP) AS begin, user_id FROM {events}, (VALUES (0), (1)) v(s)) t GROUP BY begin"),
    "stream_mask_events": _q("SELECT event_id, user_id, event_type, value FROM {events}", "events", semantics="table"),
}
