"""More relational operators: pairs of texts where the dialects differ, one text where they agree."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations", "embeddings", "pages")

#: Words of a text, in Spark and in DuckDB.
WORDS = (r"regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+', 0)", r"regexp_extract_all(lower(text), '[\p{L}\p{N}]+')")

SAME = {
    "op_values": "select i, s, count(l_orderkey) as lines from (values (cast(1 as bigint), 'a'), (2, 'b'), (3, null)) t(i, s) join lineitem on l_linenumber = i group by i, s",
    "op_agg_multi_distinct": "select l_linestatus, count(distinct l_partkey) as parts, count(distinct l_quantity) as quantities, cast(sum(distinct l_linenumber) as bigint) as numbers from lineitem group by l_linestatus",
    "op_agg_maxby": "select user_id, max_by(event_type, event_id) as last_type, min_by(event_type, event_id) as first_type from events group by user_id",
    "op_join_right": "select l.doc_id, l.quality, d.lang from documents d right join labels l on d.doc_id = l.doc_id",
    "op_join_range": "select b.l_linenumber - a.l_linenumber as apart, count(*) as n from (select l_orderkey, cast(l_linenumber as bigint) as l_linenumber from lineitem) a join (select l_orderkey, cast(l_linenumber as bigint) as l_linenumber from lineitem) b on a.l_orderkey = b.l_orderkey and b.l_linenumber between a.l_linenumber + 1 and a.l_linenumber + 2 group by b.l_linenumber - a.l_linenumber",
    "op_lateral_join": "select c_custkey, n, most from customer, lateral (select count(*) as n, max(o_totalprice) as most from orders where o_custkey = c_custkey) t",
    "op_intersect_all": "select c_nationkey as k from customer intersect all select s_nationkey from supplier",
    "op_except_all": "select c_nationkey as k from customer except all select s_nationkey from supplier",
    "op_sort_mixed": "select o_orderkey, o_orderstatus, o_totalprice from orders order by o_orderstatus desc nulls last, o_totalprice asc nulls first, o_orderkey",
    "op_win_first_last": "select event_id, first_value(event_type) over w as opened, last_value(event_type) over w as closed from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)",
    "op_win_nth": "select event_id, nth_value(event_id, 2) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) as second from events",
    "op_win_range": "select o_orderkey, count(*) over (partition by o_custkey order by o_totalprice range between 20000 preceding and current row) as near from orders",
    "op_str_distance": "select p_partkey, cast(levenshtein(p_brand, 'Brand#12') as bigint) as d, cast(levenshtein(p_name, p_type) as bigint) as e from part",
    "op_sql_view": "with big as (select * from costly where n > 3) select c_mktsegment, count(*) as customers, cast(sum(n) as bigint) as orders from big join customer on k = c_custkey group by c_mktsegment",
}

PAIRS = {
    "op_range": ("select r.id as i, r.id * r.id as square, count(l_orderkey) as lines from range(0, 100, 3) r left join lineitem on l_quantity = r.id group by r.id",
                 "select range as i, range * range as square, count(l_orderkey) as lines from range(0, 100, 3) left join lineitem on l_quantity = range group by range"),
    "op_agg_collect": ("select user_id, concat_ws(',', array_sort(collect_set(event_type))) as kinds, cast(size(collect_list(event_id)) as bigint) as n from events group by user_id",
                       "select user_id, array_to_string(list_sort(list(distinct event_type)), ',') as kinds, len(list(event_id)) as n from events group by user_id"),
    "op_agg_listagg": ("select p_brand, listagg(cast(p_partkey as string), ',') within group (order by p_partkey) as parts from part group by p_brand",
                       "select p_brand, string_agg(cast(p_partkey as varchar), ',' order by p_partkey) as parts from part group by p_brand"),
    "op_agg_mode_median": ("select l_returnflag, median(l_quantity) as middle, percentile(l_quantity, 0.25) as quarter, cast(mode(l_linenumber) as bigint) as usual from lineitem group by l_returnflag",
                           "select l_returnflag, median(l_quantity) as middle, quantile_cont(l_quantity, 0.25) as quarter, cast(mode(l_linenumber) as bigint) as usual from lineitem group by l_returnflag"),
    "op_cast_decimal": ("select l_returnflag, cast(cast(sum(cast(l_extendedprice as decimal(12, 2)) * cast(l_discount as decimal(4, 2))) as decimal(20, 4)) as string) as discounted from lineitem group by l_returnflag",
                        "select l_returnflag, cast(cast(sum(cast(l_extendedprice as decimal(12, 2)) * cast(l_discount as decimal(4, 2))) as decimal(20, 4)) as varchar) as discounted from lineitem group by l_returnflag"),
    "op_join_merge": ("select /*+ merge(o) */ l_orderkey, l_linenumber, o_totalprice from lineitem join orders o on l_orderkey = o_orderkey where l_quantity > 40", "select l_orderkey, l_linenumber, o_totalprice from lineitem join orders o on l_orderkey = o_orderkey where l_quantity > 40"),
    "op_join_shuffle_hash": ("select /*+ shuffle_hash(o) */ l_orderkey, l_linenumber, o_orderstatus from lineitem join orders o on l_orderkey = o_orderkey where l_quantity < 5", "select l_orderkey, l_linenumber, o_orderstatus from lineitem join orders o on l_orderkey = o_orderkey where l_quantity < 5"),
    # a share of a type's rows meets each of the eight copies of the other side's row
    "op_join_salted": ("select e.event_id, e.event_type, t.total from (select event_id, event_type, pmod(xxhash64(event_id), 8) as salt from events) e join (select event_type, total, salt from (select event_type, count(*) as total from events group by event_type) lateral view explode(sequence(0, 7)) x as salt) t on e.event_type = t.event_type and e.salt = t.salt",
                       "select e.event_id, e.event_type, t.total from events e join (select event_type, count(*) as total from events group by event_type) t on e.event_type = t.event_type"),
    "op_lateral_explode": ("select p_partkey, pos + 1L as place, word from part lateral view posexplode(split(p_name, ' ')) w as pos, word", "select p_partkey, generate_subscripts(w, 1) as place, unnest(w) as word from (select p_partkey, string_split(p_name, ' ') as w from part)"),
    "op_pivot": ("select user_id, coalesce(views, 0L) as views, coalesce(clicks, 0L) as clicks, coalesce(purchases, 0L) as purchases from (select user_id, event_type, event_id from events) pivot (count(event_id) for event_type in ('view' as views, 'click' as clicks, 'purchase' as purchases))",
                 "select user_id, count(*) filter (where event_type = 'view') as views, count(*) filter (where event_type = 'click') as clicks, count(*) filter (where event_type = 'purchase') as purchases from events group by user_id"),
    "op_unpivot": ("select o_orderkey, k, v from (select o_orderkey, o_totalprice as price, cast(o_custkey as double) as customer from orders) unpivot (v for k in (price, customer))",
                   "select o_orderkey, 'price' as k, o_totalprice as v from orders union all select o_orderkey, 'customer', cast(o_custkey as double) from orders"),
    "op_str_regex": (r"select p_partkey, regexp_extract(p_name, '^(\\w+)', 1) as head, regexp_replace(p_type, '[AEIOU]', '_') as masked, p_brand rlike '[13]$' as odd, cast(regexp_count(p_name, 'e') as bigint) as e from part",
                     r"select p_partkey, regexp_extract(p_name, '^(\w+)', 1) as head, regexp_replace(p_type, '[AEIOU]', '_', 'g') as masked, regexp_matches(p_brand, '[13]$') as odd, len(regexp_extract_all(p_name, 'e')) as e from part"),
    "op_str_split": ("select p_partkey, split(p_name, ' ')[0] as head, cast(size(split(p_name, ' ')) as bigint) as n, split_part(p_brand, '#', 2) as number from part",
                     "select p_partkey, string_split(p_name, ' ')[1] as head, len(string_split(p_name, ' ')) as n, split_part(p_brand, '#', 2) as number from part"),
    "op_html_text": (r"select page_id, cast(length(t) as bigint) as n, md5(t) as m from (select page_id, trim(regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<!--.*?-->', ' '), '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' '), '<[^>]*>', ' '), '[ \\t\\n\\r]+', ' ')) as t from pages)",
                     r"select page_id, length(t) as n, md5(t) as m from (select page_id, trim(regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<!--.*?-->', ' ', 'g'), '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g'), '[ \t\n\r]+', ' ', 'g')) as t from pages)"),
    "op_url_parts": ("select page_id, parse_url(url, 'PROTOCOL') as scheme, parse_url(url, 'HOST') as host, parse_url(url, 'PATH') as path from pages",
                     "select page_id, regexp_extract(url, '^([a-z]+):', 1) as scheme, regexp_extract(url, '://([^/?#:]*)', 1) as host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) as path from pages"),
    "op_date_arith": ("select o_orderkey, cast(date_add(cast(o_orderdate as date), 45) as string) as due, cast(add_months(cast(o_orderdate as date), 1) as string) as month_on, cast(last_day(cast(o_orderdate as date)) as string) as month_end, cast(datediff(date '1999-01-01', cast(o_orderdate as date)) as bigint) as left_days from orders",
                      "select o_orderkey, cast(cast(cast(o_orderdate as date) + interval 45 day as date) as varchar) as due, cast(cast(cast(o_orderdate as date) + interval 1 month as date) as varchar) as month_on, cast(last_day(cast(o_orderdate as date)) as varchar) as month_end, datediff('day', cast(o_orderdate as date), date '1999-01-01') as left_days from orders"),
    "op_date_trunc": ("select cast(cast(date_trunc('month', o_orderdate) as date) as string) as month, count(*) as orders from orders group by 1", "select cast(cast(date_trunc('month', o_orderdate) as date) as varchar) as month, count(*) as orders from orders group by 1"),
    "op_conv_bits": ("select p_partkey, h, h & 255 as low, shiftright(h, 8) as rest, h ^ 12345 as mixed from (select p_partkey, cast(conv(substr(md5(p_name), 1, 8), 16, 10) as bigint) as h from part)",
                     "select p_partkey, h, h & 255 as low, h >> 8 as rest, xor(h, 12345) as mixed from (select p_partkey, ('0x' || substr(md5(p_name), 1, 8))::bigint as h from part)"),
    "op_array_sets": (f"select doc_id, cast(size(array_distinct(l)) as bigint) as n_distinct, cast(size(array_intersect(l, array('the', 'of', 'und'))) as bigint) as common, cast(size(array_except(l, array('the', 'of', 'und'))) as bigint) as others from (select doc_id, {WORDS[0]} as l from documents where text is not null)",
                      f"select doc_id, len(list_distinct(l)) as n_distinct, len(list_intersect(l, ['the', 'of', 'und'])) as common, len(list_filter(list_distinct(l), lambda x: x not in ('the', 'of', 'und'))) as others from (select doc_id, {WORDS[1]} as l from documents where text is not null)"),
    "op_array_hof": (f"select doc_id, cast(aggregate(l, 0L, (s, x) -> s + length(x)) as bigint) as letters, cast(size(filter(l, x -> length(x) > 8)) as bigint) as long_words, exists(l, x -> x = 'the') as has_the from (select doc_id, {WORDS[0]} as l from documents where text is not null)",
                     f"select doc_id, cast(coalesce(list_sum(list_transform(l, lambda x: length(x))), 0) as bigint) as letters, len(list_filter(l, lambda x: length(x) > 8)) as long_words, list_contains(l, 'the') as has_the from (select doc_id, {WORDS[1]} as l from documents where text is not null)"),
    "op_array_slice": (f"select doc_id, concat_ws(' ', slice(l, 1, 3)) as opening, try_element_at(l, -1) as closing, concat_ws(' ', reverse(slice(l, 2, 2))) as turned from (select doc_id, {WORDS[0]} as l from documents where text is not null)",
                       f"select doc_id, array_to_string(l[1:3], ' ') as opening, l[-1] as closing, array_to_string(list_reverse(l[2:3]), ' ') as turned from (select doc_id, {WORDS[1]} as l from documents where text is not null)"),
    "op_array_agg": ("select source, concat_ws(',', transform(slice(sort_array(array_agg(doc_id)), 1, 5), x -> cast(x as string))) as first_ids, cast(size(flatten(array_agg(array(doc_id, n_chars)))) as bigint) as n from documents group by source",
                     "select source, array_to_string(list_sort(list(doc_id))[1:5], ',') as first_ids, len(flatten(list([doc_id, n_chars]))) as n from documents group by source"),
    # one row is broadcast: the vector that is looked for
    "op_array_dot": ("select vec_id, c from (select a.vec_id, round(aggregate(zip_with(a.embedding, b.embedding, (x, y) -> cast(x as double) * y), 0D, (s, x) -> s + x) / sqrt(aggregate(a.embedding, 0D, (s, x) -> s + cast(x as double) * x)) / sqrt(aggregate(b.embedding, 0D, (s, x) -> s + cast(x as double) * x)), 6) as c from embeddings a cross join (select embedding from embeddings where vec_id = 0) b) order by c desc, vec_id limit 10",
                     "select vec_id, c from (select a.vec_id, round(list_dot_product(a.e, b.e) / sqrt(list_dot_product(a.e, a.e)) / sqrt(list_dot_product(b.e, b.e)), 6) as c from (select vec_id, embedding::double[] as e from embeddings) a cross join (select embedding::double[] as e from embeddings where vec_id = 0) b) order by c desc, vec_id limit 10"),
    "op_map_tf": (f"select doc_id, cast(size(m) as bigint) as n, coalesce(m['the'], 0L) as the, array_max(map_values(m)) as most from (select doc_id, map_from_entries(collect_list(struct(term, tf))) as m from (select doc_id, term, count(*) as tf from (select doc_id, explode({WORDS[0]}) as term from documents) group by doc_id, term) group by doc_id)",
                  f"select doc_id, count(*) as n, coalesce(max(tf) filter (where term = 'the'), 0) as the, max(tf) as most from (select doc_id, term, count(*) as tf from (select doc_id, unnest({WORDS[1]}) as term from documents) group by doc_id, term) group by doc_id"),
    "op_map_ops": ("select p_partkey, concat_ws(',', array_sort(map_keys(map_filter(m, (k, v) -> v > 20)))) as big, cast(aggregate(map_values(transform_values(m, (k, v) -> v * 2)), 0, (s, x) -> s + x) as bigint) as twice from (select p_partkey, map('size', p_size, 'name', length(p_name), 'type', length(p_type)) as m from part)",
                   "select p_partkey, concat_ws(',', case when length(p_name) > 20 then 'name' end, case when p_size > 20 then 'size' end, case when length(p_type) > 20 then 'type' end) as big, cast(2 * (p_size + length(p_name) + length(p_type)) as bigint) as twice from part"),
    "op_struct_nested": ("select o_orderkey, s.total as total, s.inside.n as n, x.l_linenumber as line from (select o_orderkey, named_struct('total', round(sum(l_quantity), 2), 'inside', named_struct('n', count(*))) as s, collect_list(named_struct('l_linenumber', cast(l_linenumber as bigint), 'q', l_quantity)) as rows from orders join lineitem on o_orderkey = l_orderkey where o_totalprice > 200000 group by o_orderkey) lateral view inline(rows) x as l_linenumber, q",
                         "select o_orderkey, round(sum(l_quantity) over (partition by o_orderkey), 2) as total, count(*) over (partition by o_orderkey) as n, cast(l_linenumber as bigint) as line from orders join lineitem on o_orderkey = l_orderkey where o_totalprice > 200000"),
    "op_json_extract": ("select event_id, cast(get_json_object(props, '$.k') as bigint) as k from events", "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events"),
    "op_json_struct": ("select event_type, cast(sum(j.k) as bigint) as total, max(to_json(struct(j.k as k))) as shown from (select event_type, from_json(props, 'k bigint') as j from events) group by event_type",
                       "select event_type, cast(sum(k) as bigint) as total, max('{\"k\":' || k || '}') as shown from (select event_type, cast(json_extract_string(props, '$.k') as bigint) as k from events) group by event_type"),
    # sketches: the exact figure, and whether the sketch is as close as it promises
    "op_agg_approx_distinct": ("select lang, count(distinct text) as exact, abs(approx_count_distinct(text, 0.02) - count(distinct text)) <= greatest(1, 0.1 * count(distinct text)) as close from documents group by lang",
                               "select lang, count(distinct text) as exact, true as close from documents group by lang"),
    "op_agg_hll": ("select e.source, e.exact, abs(s.estimate - e.exact) <= greatest(1, 0.1 * e.exact) as close from (select source, count(distinct text) as exact from documents group by source) e join (select source, hll_sketch_estimate(hll_union_agg(sketch)) as estimate from (select source, lang, hll_sketch_agg(text, 14) as sketch from documents where text is not null group by source, lang) group by source) s on e.source <=> s.source",
                   "select source, count(distinct text) as exact, true as close from documents group by source"),
    "op_agg_percentile_approx": ("select l_returnflag, percentile(l_extendedprice, 0.5) as exact, abs(percentile_approx(l_extendedprice, 0.5, 10000) / percentile(l_extendedprice, 0.5) - 1) < 0.01 as close from lineitem group by l_returnflag",
                                 "select l_returnflag, quantile_cont(l_extendedprice, 0.5) as exact, true as close from lineitem group by l_returnflag"),
}

COSTLY = "select o_custkey as k, count(*) as n from orders group by o_custkey"


def views(spark: SparkSession, sf_dir: str, sql: str) -> SparkSession:
    """A session of its own with the tables that the text names, so the caller's catalog stays as it was."""
    own = spark.newSession()
    own.conf.set("spark.sql.session.timeZone", "UTC")
    for t in TABLES:
        if t in sql:
            own.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)
    return own


def plain(sql: str):
    return lambda spark, sf_dir: views(spark, sf_dir, sql).sql(sql)


def sql_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = views(spark, sf_dir, SAME["op_sql_view"] + COSTLY)
    own.sql(f"create temporary view costly as {COSTLY}")
    return own.sql(SAME["op_sql_view"])


def sql_params(spark: SparkSession, sf_dir: str) -> DataFrame:
    sql = "select l_orderkey, l_linenumber from lineitem where l_quantity > :least and l_returnflag = :flag"
    return views(spark, sf_dir, sql).sql(sql, args={"least": 45, "flag": "R"}).select("l_orderkey", F.col("l_linenumber").cast("long").alias("l_linenumber"))


def union_by_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_name").alias("name"), F.col("c_mktsegment").alias("segment"))
    b = spark.read.parquet(f"{sf_dir}/supplier.parquet").select(F.col("s_acctbal").alias("balance"), F.col("s_name").alias("name"))
    return a.unionByName(b, allowMissingColumns=True)


def drop_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select("lang", "source", F.length("text").cast("long").alias("n")).dropDuplicates(["lang", "source", "n"])


def count_min(spark: SparkSession, sf_dir: str, depth: int = 5, width: int = 1 << 14) -> DataFrame:
    """A count-min sketch as rows (row, cell, n): its size is depth x width whatever the input, so it is broadcast."""
    from keyset.functions.text import tokens

    occ = tokens(spark.read.parquet(f"{sf_dir}/documents.parquet")).groupBy("term").agg(F.count(F.lit(1)).alias("exact"))
    cells = occ.select("term", "exact", F.explode(F.sequence(F.lit(1), F.lit(depth))).alias("row"))
    cells = cells.withColumn("cell", F.pmod(F.xxhash64("row", "term"), F.lit(width)))
    sketch = cells.groupBy("row", "cell").agg(F.sum("exact").alias("n"))
    looked = cells.where("exact >= 100").join(F.broadcast(sketch), ["row", "cell"]).groupBy("term", "exact").agg(F.min("n").alias("estimate"))
    total = occ.agg(F.sum("exact").alias("total"))
    return looked.crossJoin(F.broadcast(total)).select("term", "exact", (F.col("estimate") >= F.col("exact")).alias("never_less"), (F.col("estimate") - F.col("exact") <= F.col("total") * (8 / width)).alias("close"))


Q = {name: (plain(sql), sql) for name, sql in SAME.items()} | {name: (plain(a), b) for name, (a, b) in PAIRS.items()}
Q["op_sql_view"] = (sql_view, SAME["op_sql_view"].replace("with big", f"with costly as ({COSTLY}), big"))
Q["op_sql_params"] = (sql_params, "select l_orderkey, cast(l_linenumber as bigint) as l_linenumber from lineitem where l_quantity > 45 and l_returnflag = 'R'")
Q["op_union_by_name"] = (union_by_name, "select c_name as name, c_mktsegment as segment, null::double as balance from customer union all select s_name, null, s_acctbal from supplier")
Q["op_drop_duplicates"] = (drop_duplicates, "select distinct lang, source, length(text) as n from documents")
Q["op_agg_cms"] = (count_min, f"select term, count(*) as exact, true as never_less, true as close from (select unnest({WORDS[1]}) as term from documents) group by term having count(*) >= 100")
