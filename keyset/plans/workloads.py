"""The experiments, re-expressed on the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from keyset.functions import text, zipf
from keyset.operators import blocks
from keyset.operators import index as ix
from keyset.operators.counts import TooMany, pair_occurrences
from keyset.operators.expand import pair_counts
from keyset.operators.levels import build, doc_numbers, run_table
from keyset.plans.common import QUERY_CTES, TOKENS, Entry, P, asked_levels, counted, ctes, found_keys, levels, measured, params_for, queries_for, query_scores, run_groups, runs_for, table, terms_only, words
from keyset.plans.methods import LONG, OVER, RUNNING, TOK, found, longs, rows_of, running, totals
from keyset.plans.methods import Q as METHODS
from keyset.shared import stage

Q: dict[str, Entry] = {}


def put(name: str, sql: str | None):
    def mark(f):
        Q[name] = (f, sql)
        return f

    return mark


@put("w01_collection_stats", f"select count(distinct doc_id) as m, count(*) as d, count(*) / count(distinct doc_id) as avg_words, count(distinct term) as distinct_terms from {TOK}")
def w01(spark, d):
    w = words(spark, d).where("size(terms) > 0")
    sizes = w.agg(F.count(F.lit(1)).alias("m"), F.sum(F.size("terms")).alias("d"))
    terms = w.select(F.explode(F.array_distinct("terms")).alias("term")).distinct().agg(F.count(F.lit(1)).alias("distinct_terms"))
    return sizes.crossJoin(terms).select("m", "d", (F.col("d") / F.col("m")).alias("avg_words"), "distinct_terms")


@put("w02_parameters", f"select * from (values ('df_max', {P.df_max}::bigint), ('f_very', {P.f_very}), ('window', {P.window}), ('s_max', 3), ('docs_per_peer', {P.docs_per_peer})) v(name, value) union all select 'words_of_peer_' || least(doc_id // {P.docs_per_peer}, {P.n_peers - 1}), count(*) from {TOK} group by 1")
def w02(spark, d):
    p = params_for(spark, d)
    given = spark.createDataFrame([("df_max", p.df_max), ("f_very", p.f_very), ("window", p.window), ("s_max", 3), ("docs_per_peer", p.docs_per_peer)], "name string, value long")
    peer = F.least(F.floor(F.col("doc_id") / p.docs_per_peer), F.lit(p.n_peers - 1)).cast("string")
    return given.unionByName(words(spark, d).groupBy(F.concat(F.lit("words_of_peer_"), peer).alias("name")).agg(F.sum(F.size("terms")).cast(LONG).alias("value")))


def swept(spark, d, measure):
    """(n_peers, df_max, size, n, d, t) of the runs over peers and df_max: keys, or local keys, with their lists cut at df_max, and all
    occurrences and single terms' rows.  The documents of so many peers are counted once for every df_max."""
    p, limits, out = params_for(spark, d), {}, None
    for _, n, df_max, _ in runs_for("sweep", p):
        limits.setdefault(n, []).append(df_max)
    for n, some in limits.items():
        made = counted(spark, d, tuple(sorted(some)), peers=n if n < p.n_peers else None)
        terms = rows_of(made.keys.where("size = 1")).toDF("t").withColumn("d", F.lit(made.occurrences))
        cuts = F.broadcast(spark.createDataFrame(list(enumerate(sorted(some))), "i int, df_max int"))
        rows = (made.keys if measure == "stored" else made.local).join(cuts, F.col("bucket") > F.col("i")).groupBy("df_max", "size").agg(F.sum(F.col("n") * F.least("df", "df_max")).alias("n"))
        one = rows.crossJoin(terms).select(F.lit(n).alias("n_peers"), "df_max", "size", "n", "d", "t")
        out = one if out is None else out.unionByName(one)
    return out


@put("w03_stored_per_peer", ctes("sweep") + " select n_peers::bigint as n_peers, df_max::bigint as df_max, round(s / n_peers, 6) as key_set, round(t / n_peers, 6) as term_index from (select run, sum(n) as s from ks group by run) join (select run, sum(df) as t from vocab group by run) using (run) join runs using (run)")
def w03(spark, d):
    rows = swept(spark, d, "stored").groupBy("n_peers", "df_max").agg(F.sum("n").alias("s"), F.max("t").alias("t"))
    return longs(rows.select("n_peers", "df_max", F.round(F.col("s") / F.col("n_peers"), 6).alias("key_set"), F.round(F.col("t") / F.col("n_peers"), 6).alias("term_index")))


@put("w04_inserted_per_peer", ctes("sweep") + " select n_peers::bigint as n_peers, df_max::bigint as df_max, round(sum(n) / n_peers, 6) as inserted from local join runs using (run) group by run, n_peers, df_max")
def w04(spark, d):
    rows = swept(spark, d, "inserted").groupBy("n_peers", "df_max").agg(F.sum("n").alias("n"))
    return longs(rows.select("n_peers", "df_max", F.round(F.col("n") / F.col("n_peers"), 6).alias("inserted")))


@put("w05_is_ratio_by_size", ctes("sweep") + ", o as (select run, count(*) as d from occ group by run) select n_peers::bigint as n_peers, df_max::bigint as df_max, size::bigint as size, round(sum(n) / max(d), 6) as ratio from local join runs using (run) join o using (run) group by run, n_peers, df_max, size")
def w05(spark, d):
    return longs(swept(spark, d, "inserted").select("n_peers", "df_max", "size", F.round(F.col("n") / F.col("d"), 6).alias("ratio")))


@put("w06_query_set", ctes() + QUERY_CTES + " select count(*) as queries, round(avg(n), 6) as mean_terms, min(n) as least, max(n) as most from (select query_id, count(*) as n from qt group by query_id)")
def w06(spark, d):
    return longs(queries_for(spark, d).select(F.size("terms").alias("n")).agg(F.count(F.lit(1)).alias("queries"), F.round(F.avg("n"), 6).alias("mean_terms"), F.min("n").alias("least"), F.max("n").alias("most")))


@put("w07_retrieved_per_query", ctes("sweep") + QUERY_CTES + " select n_peers::bigint as n_peers, df_max::bigint as df_max, round(sum(n) / (select count(distinct query_id) from qt), 6) as key_set, round(max(t) / (select count(distinct query_id) from qt), 6) as term_index from found join runs using (run) join (select run, sum(df) as t from qt join vocab using (term) group by run) using (run) group by run, n_peers, df_max")
def w07(spark, d):
    """Runs that differ in df_max alone are answered from one index."""
    q, out = queries_for(spark, d), None
    n = q.agg(F.count(F.lit(1)).alias("q"))
    for name, runs in run_groups(spark, d, "sweep"):
        vocab = asked_levels(spark, d, name).vocab.withColumnRenamed("run", "base")
        ours = ix.other_thresholds(found_keys(spark, d, name), runs).groupBy("base", "n_peers", "df_max").agg(F.sum(F.least("df", "df_max")).alias("n"))
        theirs = q.select(F.explode("terms").alias("term")).join(vocab, "term").groupBy("base").agg(F.sum("df").alias("t"))
        one = ours.join(theirs, "base").crossJoin(n).select("n_peers", "df_max", F.round(F.col("n") / F.col("q"), 6).alias("key_set"), F.round(F.col("t") / F.col("q"), 6).alias("term_index"))
        out = one if out is None else out.unionByName(one)
    return longs(out)


def overlaps(spark, d, kind):
    """(run, n_peers, df_max, overlap, retrieved) of the runs of a setting."""
    q, out = queries_for(spark, d), None
    for name, runs in run_groups(spark, d, kind):
        lv, some, scores = asked_levels(spark, d, name), found_keys(spark, d, name), query_scores(spark, d, name)
        every = stage(ix.other_thresholds(some, runs), "found")
        post = ix.postings(lv, wanted=some.select("run", "key").distinct(), scores=scores)
        fetched = every.groupBy("run").agg(F.sum(F.least("df", "df_max")).alias("retrieved"))
        one = ix.overlaps(every, post, q, scores, runs).join(fetched, "run").join(F.broadcast(runs), "run").select("run", "n_peers", "df_max", "overlap", "retrieved")
        out = one if out is None else out.unionByName(one)
    return out


@put("w08_top20_overlap", ctes("sweep") + QUERY_CTES + f", ov as ({OVER}) select n_peers::bigint as n_peers, df_max::bigint as df_max, round(overlap, 6) as overlap from ov join runs using (run)")
def w08(spark, d):
    return longs(overlaps(spark, d, "sweep").select("n_peers", "df_max", F.round("overlap", 6).alias("overlap")))


POINTS = (653_546, 10_000_000, 1_000_000_000)


W09 = """, mine as (select (select sum(df) from vocab) / (select m from co) as t, (select sum(n) from ks) / (select m from co) as k,
 (select avg(x) from (select sum(df) as x from qt join vocab using (term) group by query_id)) / (select m from co) as slope, (select avg(x) from (select sum(n) as x from found group by query_id)) as flat),
c as (select 'printed' as source, 130.0::double as t, 5290.0::double as k, 0.148::double as slope, 2535.0::double as flat union all select 'measured', t, k, slope, flat from mine)
select m as docs, source, round(m * t + 1.5e6 * slope * m, 3) as term_index, round(m * k + 1.5e6 * flat, 3) as key_set, round((m * t + 1.5e6 * slope * m) / (m * k + 1.5e6 * flat), 6) as ratio from c, (values """


@put("w09_monthly_traffic", ctes() + QUERY_CTES + W09 + ", ".join(f"({x}::bigint)" for x in POINTS) + ") v(m)")
def w09(spark, d):
    """The printed coefficients, and those of this collection: stored postings a document, retrieved postings a query."""
    lv, f = levels(spark, d), found_keys(spark, d)
    docs = ix.collection(lv).agg(F.max("m").alias("m"))
    stored = ix.stored(lv).agg(F.sum("n").alias("s")).crossJoin(lv.vocab.agg(F.sum("df").alias("i")))
    per = lambda t, c, name: t.groupBy("query_id").agg(F.sum(c).alias("x")).agg(F.avg("x").alias(name))
    flat = per(f, F.least("df", F.lit(params_for(spark, d).df_max)), "flat")
    slope = per(queries_for(spark, d).select("query_id", F.explode("terms").alias("term")).join(lv.vocab, "term"), "df", "retrieved")
    mine = docs.crossJoin(stored).crossJoin(flat).crossJoin(slope).select(F.lit("measured").alias("source"), (F.col("i") / F.col("m")).alias("t"), (F.col("s") / F.col("m")).alias("k"), (F.col("retrieved") / F.col("m")).alias("slope"), "flat")
    both = spark.createDataFrame([("printed", 130.0, 5290.0, 0.148, 2535.0)], "source string, t double, k double, slope double, flat double").unionByName(mine)
    rows = both.crossJoin(spark.createDataFrame([(x,) for x in POINTS], "docs long"))
    t, k = F.col("docs") * F.col("t") + F.col("slope") * 1.5e6 * F.col("docs"), F.col("docs") * F.col("k") + F.col("flat") * 1.5e6
    return rows.select("docs", "source", F.round(t, 3).alias("term_index"), F.round(k, 3).alias("key_set"), F.round(t / k, 6).alias("ratio"))


@put("w11_list_lengths", ctes() + " select 'key set' as approach, count(*) as n_lists, max(n)::bigint as longest, round(avg(n), 6) as mean from ks union all select 'term index', count(*), max(df), round(avg(df), 6) from vocab")
def w11(spark, d):
    lv = levels(spark, d)
    row = lambda t, c, name: t.agg(F.count(F.lit(1)).alias("n_lists"), F.max(c).alias("longest"), F.round(F.avg(c), 6).alias("mean")).select(F.lit(name).alias("approach"), "n_lists", F.col("longest").cast(LONG).alias("longest"), "mean")
    return row(ix.stored(lv), "n", "key set").unionByName(row(lv.vocab, "df", "term index"))


W12 = f""", f as (select size, df, rank() over (partition by size order by df desc) as rank from ks), fit as (select size, -regr_slope(ln(df), ln(rank)) as a from f group by size),
pf as (select size, (1 - pow({P.f_rare} / {P.f_very}, (a - 1) / a)) / (1 - pow(1.0 / {P.f_very}, (a - 1) / a)) as p from fit)
select cast(l.size as bigint) as size, round(sum(n) / (select count(*) from occ), 6) as measured, case l.size when 1 then 1.0::double when 2 then round((select p * p from pf where size = 1) * {P.window - 1}, 6) else round((select p * p from pf where size = 2) * {(P.window - 1) * (P.window - 2) // 2}, 6) end as predicted from local l group by l.size"""


@put("w12_predicted_vs_measured", ctes("peers") + W12)
def w12(spark, d):
    """Inserted postings for each occurrence, by size, and the bound with the exponents fitted on the size before."""
    lv, p = levels(spark, d, "peers"), params_for(spark, d)
    bound = None
    for size in (1, 2):
        g = (F.col("a") - 1) / F.col("a")
        share = (1 - F.pow(F.lit(p.f_rare / p.f_very), g)) / (1 - F.pow(F.lit(1.0 / p.f_very), g))
        one = zipf.fit(lv.keys.where(F.col("size") == size), "df").select(F.lit(size + 1).alias("size"), F.round(zipf.index_ratio(size + 1, p.window, share), 6).alias("predicted"))
        bound = one if bound is None else bound.unionByName(one)
    rows = ix.inserted(lv).groupBy("size").agg(F.sum("n").alias("n")).crossJoin(lv.arr.agg(F.sum(F.size("terms")).alias("d")))
    return longs(rows.join(F.broadcast(bound), "size", "left").select("size", F.round(F.col("n") / F.col("d"), 6).alias("measured"), F.coalesce("predicted", F.lit(1.0)).alias("predicted")))


@put("w13_keys_per_query", ctes() + QUERY_CTES + " select q, round(avg(k), 6) as measured, (q + q * (q - 1) / 2 + q * (q - 1) * (q - 2) / 6)::double as bound from (select query_id, count(distinct term) as q from qt group by query_id) join (select query_id, count(*) as k from found group by query_id) using (query_id) group by q")
def w13(spark, d):
    k = found(spark, d)[2].groupBy("query_id").agg(F.count(F.lit(1)).alias("k"))
    q = queries_for(spark, d).select("query_id", F.size("terms").cast(LONG).alias("q"))
    return q.join(k, "query_id").groupBy("q").agg(F.round(F.avg("k"), 6).alias("measured"), zipf.n_keys(F.col("q")).alias("bound"))


@put("w15_threshold_tradeoff", ctes("thresholds") + QUERY_CTES + f", ov as ({OVER}) select df_max::bigint as df_max, round(overlap, 6) as overlap, (select cast(sum(n) as bigint) from ks where ks.run = runs.run) as stored, (select cast(sum(n) as bigint) from found where found.run = runs.run) as retrieved from ov join runs using (run)")
def w15(spark, d):
    """All keys are counted for every threshold at once; what is retrieved needs the keys of the queries alone."""
    limits = sorted(x for _, _, x, _ in runs_for("thresholds", params_for(spark, d)))
    cuts = F.broadcast(spark.createDataFrame(list(enumerate(limits)), "i int, df_max int"))
    s = counted(spark, d, tuple(limits)).keys.join(cuts, F.col("bucket") > F.col("i")).groupBy("df_max").agg(F.sum(F.col("n") * F.least("df", "df_max")).alias("stored"))
    return longs(overlaps(spark, d, "thresholds").join(s, "df_max").select("df_max", F.round("overlap", 6).alias("overlap"), "stored", "retrieved"))


STRIP = (r"regexp_replace(regexp_replace(regexp_replace(html, '(?s)<!--.*?-->', ' '), '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' '), '<[^>]*>', ' ')",
         r"regexp_replace(regexp_replace(regexp_replace(html, '(?s)<!--.*?-->', ' ', 'g'), '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g')")
#: Other collections as (doc_id, list of items in order): in SQL and, below, in Spark.
ITEMS = {
    "baskets": "select l_orderkey as doc_id, list(cast(l_partkey as varchar) order by l_linenumber, l_partkey, l_suppkey) as l from lineitem group by l_orderkey",
    "parts": "select p_partkey as doc_id, string_split(lower(p_name || ' ' || p_brand || ' ' || p_type), ' ') as l from part",
    "pages": f"select page_id as doc_id, regexp_extract_all(lower({STRIP[1]}), '[\\p{{L}}\\p{{N}}]+') as l from pages",
    "chats": "select conv_id as doc_id, regexp_extract_all(lower(string_agg(text, ' ' order by turn)), '[\\p{L}\\p{N}]+') as l from conversations group by conv_id",
}


def items(spark, d, name):
    """(doc_id, terms) of another collection than the documents."""
    if name == "baskets":
        rows = F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey", "l_suppkey")))
        return table(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("doc_id")).agg(F.transform(rows, lambda x: x["l_partkey"].cast("string")).alias("terms"))
    if name == "parts":
        return table(spark, d, "part").select(F.col("p_partkey").alias("doc_id"), F.split(F.lower(F.concat_ws(" ", "p_name", "p_brand", "p_type")), " ").alias("terms"))
    if name == "pages":
        return table(spark, d, "pages").select(F.col("page_id").alias("doc_id"), text.terms(F.expr(STRIP[0])).alias("terms"))
    turns = F.array_sort(F.collect_list(F.struct("turn", "text")))
    return table(spark, d, "conversations").groupBy(F.col("conv_id").alias("doc_id")).agg(text.terms(F.concat_ws(" ", F.transform(turns, lambda x: x["text"]))).alias("terms"))


def built(spark, docs, p):
    """One index over all of ``docs`` (doc_id, terms)."""
    return build(stage(docs, "items"), run_table(spark, runs_for("one", p)), p)


def by_class(lv):
    return longs(lv.keys.groupBy("size", "class").agg(F.count(F.lit(1)).alias("keys"), F.sum(F.least("df", F.lit(lv.params.df_max))).alias("postings")))


BY_CLASS = " select size, class, count(*) as keys, cast(sum(n) as bigint) as postings from ks group by size, class"
for _name in ITEMS:
    Q[f"w19_{_name}"] = (lambda spark, d, name=_name: by_class(built(spark, items(spark, d, name), params_for(spark, d))), ctes(source=ITEMS[_name]) + BY_CLASS)


def by_language(spark, d):
    """An index for each language, with the thresholds of the whole collection."""
    docs, p, out = table(spark, d, "documents"), params_for(spark, d), None
    for lang in text.LANGUAGES:
        one = by_class(built(spark, docs.where(F.col("lang") == lang).select("doc_id", text.terms(F.col("text")).alias("terms")), p)).withColumn("lang", F.lit(lang))
        out = one if out is None else out.unionByName(one)
    return out


Q["w18_by_language"] = (by_language, " union all ".join(f"select '{x}' as lang, * from ({ctes(source=TOKENS + f' where lang = {chr(39)}{x}{chr(39)}')}{BY_CLASS})" for x in text.LANGUAGES))


def context_sweep(spark, d):
    """Keys of two terms and their postings by window and by context."""
    out = None
    for w in (5, 10, 20, 40):
        lv = build(words(spark, d), run_table(spark, runs_for("one", params_for(spark, d))), params_for(spark, d).but(window=w, s_max=2))
        one = lv.documents_of(sizes=(2,)).agg(F.lit(f"sliding {w}").alias("context"), F.countDistinct("key").alias("keys"), F.count(F.lit(1)).alias("rows"))
        out = one if out is None else out.unionByName(one)
    for name in ("k3a_block", "k3b_sentence", "k3c_paragraph", "k3d_document"):
        out = out.unionByName(METHODS[name][0](spark, d).select(F.lit(name[4:]).alias("context"), F.col("n_keys").alias("keys"), F.col("n_rows").alias("rows")))
    return out


Q["w17_context_sweep"] = (context_sweep, " union all ".join([f"select 'sliding {w}' as context, count(distinct key) as keys, count(*) as rows from ({ctes('one', w, 2)} select key from d2)" for w in (5, 10, 20, 40)] + [f"select '{n[4:]}', n_keys, n_rows from ({METHODS[n][1]})" for n in ("k3a_block", "k3b_sentence", "k3c_paragraph", "k3d_document")]))

WIDE_WINDOW = 1 << 20


@put("k3e_window_over_documents", METHODS["k3d_document"][1])
def k3e(spark, d):
    """A window longer than every document gives the keys of the whole-document context."""
    p = params_for(spark, d).but(window=WIDE_WINDOW, s_max=2)
    try:
        return totals(blocks.pair_frequencies(text.arrays(table(spark, d, "documents").where("doc_id is not null")), p, p.window))
    except TooMany:  # the index itself is built
        pass
    lv = build(words(spark, d), run_table(spark, runs_for("one", params_for(spark, d))), p)
    df = lv.documents_of(sizes=(2,)).groupBy("key").agg(F.count(F.lit(1)).alias("df"))
    return df.agg(F.count(F.lit(1)).alias("n_keys"), F.sum("df").alias("n_rows"), F.max("df").alias("most"))


FILTERS = {"none": (99, 99, False), "size": (2, 99, False), "proximity": (99, 2, False), "redundancy": (99, 99, True), "all": (2, 2, True)}
PART_DF_MAX = 60


@put("w16_filter_ablation", f"""with m as (select doc_id, l as t, unnest(range(1, 1 << len(l)::int)) as mask from ({ITEMS['parts']}) where len(l) = len(list_distinct(l))),
k as materialized (select doc_id, list_sort(list_filter(t, lambda x, i: (mask >> (i - 1)) & 1 = 1)) as w, floor(log2(mask))::bigint - floor(log2(mask & -mask))::bigint as span from m),
f as materialized (select w, count(*) as df from k group by w), sub as materialized (select w, list_filter(w, lambda x, i: i <> j) as p from (select w, unnest(range(1, len(w) + 1)) as j from f where len(w) > 1)),
bad as materialized (select distinct sub.w from sub join f on f.w = sub.p where f.df <= {PART_DF_MAX}),
c(name, size, near, minimal) as (values ('none', 99, 99, false), ('size', 2, 99, false), ('proximity', 99, 2, false), ('redundancy', 99, 99, true), ('all', 2, 2, true))
select name, count(distinct k.w) as keys, count(*) as rows from c join k on len(k.w) <= c.size and k.span <= c.near left join bad on bad.w = k.w where not (c.minimal and bad.w is not null) group by name""")
def w16(spark, d):
    """Keys and postings of the parts' words without the filters, with one of them, with all (size 2, words at most 2 apart)."""
    t = items(spark, d, "parts").where("size(terms) = size(array_distinct(terms))")
    m = t.withColumn("mask", F.explode(F.sequence(F.lit(1), F.expr("shiftleft(1, size(terms)) - 1"))))
    high, low = F.floor(F.log2("mask")), F.floor(F.log2(F.col("mask").bitwiseAND(-F.col("mask"))))
    k = stage(m.select("doc_id", F.array_sort(F.filter("terms", lambda x, i: F.col("mask").bitwiseAND(F.pow(F.lit(2.0), i).cast("int")) > 0)).alias("w"), (high - low).alias("span")), "subsets")
    f = k.groupBy("w").agg(F.count(F.lit(1)).alias("df"))
    sub = f.where("size(w) > 1").select("w", F.explode(F.transform("w", lambda gone: F.filter("w", lambda x: x != gone))).alias("p"))
    bad = sub.join(f.withColumnRenamed("w", "p"), "p").where(F.col("df") <= PART_DF_MAX).select("w").distinct().withColumn("bad", F.lit(True))
    marked, out = k.join(bad, "w", "left"), None
    for name, (size, near, minimal) in FILTERS.items():
        rows = marked.where((F.size("w") <= size) & (F.col("span") <= near) & (F.col("bad").isNull() if minimal else F.lit(True)))
        one = rows.agg(F.lit(name).alias("name"), F.countDistinct("w").alias("keys"), F.count(F.lit(1)).alias("rows"))
        out = one if out is None else out.unionByName(one)
    return out


@put("w06b_known_item", ctes() + ", w as (select item_id, unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) as term from benchmark), r as (select item_id, term, row_number() over (partition by item_id order by df, term) as n from (select distinct item_id, term from w) join vocab using (term) semi join b1 using (term)) select item_id, array_to_string(list(term order by term), ' ') as terms, count(*) as n_terms from r where n <= 3 group by item_id")
def w06b(spark, d):
    """Known-item queries: the three rarest broad terms of each benchmark item."""
    lv = levels(spark, d)
    broad = lv.keys.where("size = 1 and class = 'broad'").select(F.col("key").alias("term"), "df")
    own = table(spark, d, "benchmark").select("item_id", F.explode(F.array_distinct(text.terms(F.col("text")))).alias("term")).join(broad, "term")
    rare = own.withColumn("n", F.row_number().over(Window.partitionBy("item_id").orderBy("df", "term"))).where("n <= 3")
    return rare.groupBy("item_id").agg(F.concat_ws(" ", F.array_sort(F.collect_list("term"))).alias("terms"), F.count(F.lit(1)).alias("n_terms"))


W10 = f"with r as materialized ({'select * from ' + RUNNING}), p(l) as (select (count(*) // 2)::bigint from r union all select count(*) from r), f as (select l0 as l, term, count(*) as cf from (select p.l as l0, r.term from r join p on r.l <= p.l) group by all), k as (select l, cf, rank() over (partition by l order by cf desc) as rank from f), s as (select l, -regr_slope(ln(cf), ln(rank)) as a, exp(regr_intercept(ln(cf), ln(rank))) as c, max(cf) as most from k group by l)"


@put("w10_zipf_two_samples", W10 + f" select l, round(a, 6) as a, most, round(pow(c / {P.f_very}, 1 / a), 4) as rank_very, round(pow(c / {P.f_rare}, 1 / a), 4) as rank_rare from s")
def w10(spark, d):
    """The power law of half the collection and of all of it, with the ranks at which terms turn very frequent and rare."""
    p, total = params_for(spark, d), measured(spark, d)["occurrences"]
    occ, out = stage(running(spark, d), "running"), None
    for l in (total // 2, total):
        cf = occ.where(F.col("l") <= l).groupBy("term").agg(F.count(F.lit(1)).alias("cf"))
        at = lambda f: F.round(F.pow(F.col("c") / f, 1 / F.col("a")), 4)
        one = zipf.fit(cf).crossJoin(cf.agg(F.max("cf").alias("most"))).select(F.lit(l).cast(LONG).alias("l"), F.round("a", 6).alias("a"), "most", at(p.f_very).alias("rank_very"), at(p.f_rare).alias("rank_rare"))
        out = one if out is None else out.unionByName(one)
    return out


@put("w14_single_term_queries", ctes() + QUERY_CTES + " select count(*) as queries, max(n)::bigint as most, count(*) filter (where n > df_max) as above, max(df) as longest_list from (select distinct term from qt) q join ks on ks.key = q.term and ks.size = 1")
def w14(spark, d):
    """Every query term as a query of its own: what is fetched stays within df_max, however long the term's list is."""
    q = queries_for(spark, d).select(F.explode("terms").alias("key")).distinct()
    rows = q.join(ix.stored(levels(spark, d)).where("size = 1"), "key")
    return rows.agg(F.count(F.lit(1)).alias("queries"), F.max("n").cast(LONG).alias("most"), F.count(F.when(F.col("n") > F.col("df_max"), 1)).alias("above"), F.max("df").alias("longest_list"))


@put("k4_pair_occurrences", ctes() + " select key, count(distinct doc_id) as df, cf from (select key, doc_id, count(*) over (partition by key) as cf from an) group by key, cf")
def k4(spark, d):
    """How often two terms share a window, beside the number of documents."""
    try:
        return pair_occurrences(text.arrays(table(spark, d, "documents").where("doc_id is not null")), params_for(spark, d))
    except TooMany:  # the index itself is built
        pass
    lv = levels(spark, d)
    two = lv.parts[1]
    counts = pair_counts(two.marks, lv.params.window).groupBy("run", "code").agg(F.sum("n").alias("cf"))
    df = two.docs.groupBy("run", "code").agg(F.count(F.lit(1)).alias("df"))
    return counts.join(df, ["run", "code"]).join(two.names, ["run", "code"]).select("key", "df", "cf")


W21 = """, qn as (select query_id, row_number() over (order by query_id) - 1 as number from (select distinct query_id from qt)), ours_n as (select query_id, cast(sum(n) as bigint) as k from found group by query_id), theirs_n as (select query_id, cast(sum(df) as bigint) as t from qt join vocab using (term) group by query_id)
select strftime(ts, '%Y-%m-%d') as day, count(*) as queries, cast(sum(k) as bigint) as key_set, cast(sum(t) as bigint) as term_index from events e join qn on qn.number = e.event_id % (select count(*) from qn) join ours_n using (query_id) join theirs_n using (query_id) group by 1"""


@put("w21_query_load", ctes() + QUERY_CTES + W21)
def w21(spark, d):
    """Every event sends a query: postings that travel each day, by approach."""
    q = queries_for(spark, d)
    numbers = doc_numbers(q.select(F.col("query_id").alias("doc_id"))).select(F.col("doc_id").alias("query_id"), "number")
    ours = found_keys(spark, d).groupBy("query_id").agg(F.sum(F.least("df", F.lit(params_for(spark, d).df_max))).alias("k"))
    theirs = q.select("query_id", F.explode("terms").alias("term")).join(terms_only(spark, d).vocab, "term").groupBy("query_id").agg(F.sum("df").alias("t"))
    sent = table(spark, d, "events").select(F.date_format(F.col("ts").cast("timestamp"), "yyyy-MM-dd").alias("day"), F.pmod("event_id", F.lit(max(1, q.count()))).alias("number"))
    rows = sent.join(numbers, "number").join(ours, "query_id").join(theirs, "query_id")
    return longs(rows.groupBy("day").agg(F.count(F.lit(1)).alias("queries"), F.sum("k").alias("key_set"), F.sum("t").alias("term_index")))
