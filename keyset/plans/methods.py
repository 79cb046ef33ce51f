"""Methods, variants, baselines and measures as registered queries, each with SQL by definition."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyset.functions import text, zipf
from keyset.operators import blocks
from keyset.operators import index as ix
from keyset.operators.counts import TooMany
from keyset.operators.levels import pack, term_numbers
from keyset.plans.common import P, QUERY_CTES, Entry, asked_levels, counted, ctes, found_keys, kept_postings, levels, params_for, queries_for, query_scores, table, terms_only, words
from keyset.shared import spread, stage

Q: dict[str, Entry] = {}
LONG = "long"


def put(name: str, sql: str | None):
    def mark(f):
        Q[name] = (f, sql)
        return f

    return mark


def longs(df: DataFrame) -> DataFrame:
    """Whole numbers as longs, as DuckDB counts."""
    return df.select(*[F.col(c).cast(LONG).alias(c) if t in ("int", "bigint", "smallint") else F.col(c) for c, t in df.dtypes])


TOK = "(select doc_id, unnest(l) as term, generate_subscripts(l, 1) - 1 as pos from (select doc_id, regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+') as l from documents))"

# Text ---------------------------------------------------------------------------------------


@put("p1_tokens", f"select doc_id, count(*) as n_terms, count(distinct term) as n_distinct, max(pos) + 1 as last_pos from {TOK} group by doc_id")
def p1(spark, d):
    return longs(text.tokens(table(spark, d, "documents")).groupBy("doc_id").agg(F.count("term").alias("n_terms"), F.countDistinct("term").alias("n_distinct"), (F.max("pos") + 1).alias("last_pos")))


def p2(spark, d):
    docs = table(spark, d, "documents").select("doc_id", "lang", text.terms(F.col("text")).alias("terms"))
    return longs(docs.select("doc_id", F.size(text.without_stop_words(F.col("terms"), F.col("lang"), text.stop_words())).alias("n_terms")).where("n_terms > 0"))


def p2_sql() -> str:
    """The lists of all four languages, stated in the text."""
    lists = " ".join(f"when '{lang}' then term not in ({', '.join(chr(39) + w.replace(chr(39), chr(39) * 2) + chr(39) for w in sorted(words))})" for lang, words in text.stop_words().items())
    return f"select doc_id, count(*) as n_terms from (select doc_id, lang, unnest(regexp_extract_all(lower(text), '[\\p{{L}}\\p{{N}}]+')) as term from documents) where case lang {lists} else true end group by doc_id"


Q["p2_stop_words"] = (p2, p2_sql)


@put("p3_stems", None)
def p3(spark, d):
    from keyset.functions.stem import stem

    words = text.tokens(table(spark, d, "documents").where("lang = 'en'")).select("term").distinct()
    return words.select("term", stem("term").alias("stem"))


@put("p4_very_frequent", f"select term, count(*) as cf from {TOK} group by term having count(*) > {P.f_very}")
def p4(spark, d):
    return text.tokens(table(spark, d, "documents")).groupBy("term").agg(F.count(F.lit(1)).alias("cf")).where(F.col("cf") > params_for(spark, d).f_very)


def running(spark, d):
    """(term, l): every occurrence with its place in the collection.

    Documents are dealt in ranges of the id; the ranges' sizes are summed on the driver (a row for
    each range), and each range counts on from what comes before it.
    """
    ranges = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = words(spark, d).repartitionByRange(ranges, "doc_id").withColumn("part", F.spark_partition_id())
    occ = stage(dealt.select("doc_id", "terms", "part", F.size("terms").alias("n")), "ranges")
    before, rows = 0, []
    for part, n in sorted(map(tuple, occ.groupBy("part").agg(F.sum("n")).collect())):
        rows.append((part, before))
        before += n or 0
    offsets = F.broadcast(spark.createDataFrame(rows, "part int, offset long"))
    inside = F.coalesce(F.sum("n").over(Window.partitionBy("part").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = occ.withColumn("inside", inside).join(offsets, "part")
    return starts.select((F.col("offset") + F.col("inside")).alias("before"), F.posexplode("terms").alias("pos", "term")).select("term", (F.col("before") + F.col("pos") + 1).alias("l"))


RUNNING = f"(select term, row_number() over (order by doc_id, pos) as l from {TOK})"
PREFIXES = (100_000, 200_000, 300_000)


@put("p5_growing_stop_set", f"select p.l::bigint as l, term, count(*) as cf from {RUNNING} r join (values {', '.join(f'({x})' for x in PREFIXES)}) p(l) on r.l <= p.l group by p.l, term having count(*) > {P.f_very // 4}")
def p5(spark, d):
    ls = F.broadcast(spark.createDataFrame([(x,) for x in PREFIXES], "p long"))
    return running(spark, d).join(ls, F.col("l") <= F.col("p")).groupBy(F.col("p").alias("l"), "term").agg(F.count(F.lit(1)).alias("cf")).where(F.col("cf") > params_for(spark, d).f_very // 4)


@put("p6_compact", ctes() + " select doc_id, count(*) as n, max(pos) as last_pos, cast(sum(pos) as bigint) as sum_pos from occ group by doc_id")
def p6(spark, d):
    return longs(levels(spark, d).occ.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"), F.max("pos").alias("last_pos"), F.sum("pos").alias("sum_pos")))


@put("p7_peers", f"select how, peer, docs from (select 'range' as how, cast(least(doc_id // {P.docs_per_peer}, {P.n_peers - 1}) as varchar) as peer, count(*) as docs from documents group by 2 union all select 'hash', cast(('0x' || substr(md5(cast(doc_id as varchar)), 1, 8))::bigint % {P.n_peers} as varchar), count(*) from documents group by 2 union all select 'source', source, count(*) from documents group by 2)")
def p7(spark, d):
    p, docs = params_for(spark, d), table(spark, d, "documents")
    how = {"range": F.least(F.floor(F.col("doc_id") / p.docs_per_peer), F.lit(p.n_peers - 1)).cast("string"), "hash": text.owner(F.col("doc_id").cast("string"), p.n_peers).cast("string"), "source": F.col("source")}
    every = docs.select(F.explode(F.map_from_arrays(F.array(*map(F.lit, how)), F.array(*how.values()))).alias("how", "peer"))  # one scan for all three
    return every.groupBy("how", "peer").agg(F.count(F.lit(1)).alias("docs"))


@put("p8_key_owner", ctes() + " select ('0x' || substr(md5(term), 1, 8))::bigint % 28 as owner_id, count(*) as terms from vocab group by 1")
def p8(spark, d):
    return longs(levels(spark, d).vocab.groupBy(text.owner(F.col("term"), 28).alias("owner_id")).agg(F.count(F.lit(1)).alias("terms")))


@put("p10_vocabulary", ctes() + ", h as (select cf, count(*) as n from vocab group by cf), r as (select cf, coalesce(sum(n) over (order by cf desc rows between unbounded preceding and 1 preceding), 0) + 1 as rank from h) select term, cf, df, cast(rank as bigint) as rank from vocab join r using (cf)")
def p10(spark, d):
    v = levels(spark, d).vocab
    return v.join(zipf.ranked(v).select(F.col("freq").alias("cf"), "rank"), "cf").select("term", "cf", "df", "rank")


@put("p11_prefix", f"select term, count(*) as cf from {RUNNING} where l <= {PREFIXES[0]} group by term")
def p11(spark, d):
    return running(spark, d).where(F.col("l") <= PREFIXES[0]).groupBy("term").agg(F.count(F.lit(1)).alias("cf"))


# Keys ---------------------------------------------------------------------------------------


@put("k1_canonical", "select p_partkey, array_to_string(list_sort(list_distinct(string_split(lower(p_name || ' ' || p_type), ' '))), ' ') as key from part")
def k1(spark, d):
    return table(spark, d, "part").select("p_partkey", F.concat_ws(" ", F.array_sort(F.array_distinct(F.split(F.lower(F.concat_ws(" ", "p_name", "p_type")), " ")))).alias("key"))


@put("k3_sliding_pairs", ctes() + " select key, count(*) as df from d2 group by key")
def k3(spark, d):
    return levels(spark, d).doc_keys.where("size = 2").groupBy("key").agg(F.count(F.lit(1)).alias("df"))


#: Positions that no document has, so that a window holds it whole.
WIDE_WINDOW = 1 << 40


def totals(pairs: DataFrame) -> DataFrame:
    """Numbers of keys and of their rows, and the most documents of a key, from (df, n)."""
    return longs(pairs.groupBy().agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_keys"), F.sum(F.col("n") * F.col("df")).alias("n_rows"), F.max("df").alias("most")))


def context_pairs(how: str):
    """Pairs that share a part of a document. Pairs are packed numbers made inside the rows of parts, and a
    document's parts lie in one task, so only the tasks' distinct pairs are shuffled. Those of whole documents are
    many more than their terms, and are made and counted by blocks of terms."""

    def f(spark, d):
        p = params_for(spark, d)
        docs = spread(table(spark, d, "documents").where("doc_id is not null"))  # as in SQL, a row without an id counts for no document
        if how == "document":
            try:
                return totals(blocks.pair_frequencies(text.contexts(docs, how, p.window, rows=True), p, WIDE_WINDOW))
            except TooMany:  # terms that are not sent to the workers are joined
                pass
        occ = text.contexts(docs, how, p.window)
        counts = occ.groupBy("term", "doc_id").agg(F.count(F.lit(1)).alias("tf")).groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("tf").alias("cf"))
        numbers = term_numbers(counts.where((F.col("df") > p.df_max) & (F.col("cf") <= p.f_very)))
        tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))  # pairs multiply these rows
        marks = occ.join(numbers, "term").select("doc_id", "part", "number").repartition(tasks, "doc_id")
        sets = marks.groupBy("doc_id", "part").agg(F.array_sort(F.collect_set("number")).alias("t"))
        a = sets.select("doc_id", "t", F.posexplode("t").alias("i", "a"))
        rows = a.select("doc_id", "a", F.explode(F.expr("slice(t, i + 2, size(t))")).alias("b")).select("doc_id", pack(F.col("a"), F.col("b")).alias("key"))
        rows = rows if how == "document" else rows.distinct()  # a document that is one part has each pair once
        return rows.groupBy("key").agg(F.count(F.lit(1)).alias("df")).groupBy().agg(F.count(F.lit(1)).alias("n_keys"), F.sum("df").alias("n_rows"), F.max("df").alias("most"))

    return f


def context_sql(source: str) -> str:
    return f"""with o as materialized ({source}), t as (select term from o group by term having count(distinct doc_id) > {P.df_max} and count(*) <= {P.f_very}), s as materialized (select distinct doc_id, part, term from o semi join t using (term)),
k as (select x.term || ' ' || y.term as key, count(distinct x.doc_id) as df from s x join s y on x.doc_id = y.doc_id and x.part = y.part and x.term < y.term group by 1) select count(*) as n_keys, cast(sum(df) as bigint) as n_rows, max(df) as most from k"""


# Block, sentence, paragraph and whole-document contexts over all documents.
Q["k3a_block"] = (context_pairs("block"), context_sql(f"select doc_id, pos // {P.window} as part, term from {TOK}"))
for _name, _how, _cut in (("k3b_sentence", "sentence", "[.!?]+"), ("k3c_paragraph", "paragraph", "\\n+")):
    Q[_name] = (context_pairs(_how), context_sql(f"select doc_id, part, unnest(regexp_extract_all(lower(piece), '[\\p{{L}}\\p{{N}}]+')) as term from (select doc_id, unnest(s) as piece, generate_subscripts(s, 1) as part from (select doc_id, regexp_split_to_array(text, '{_cut}') as s from documents))"))
Q["k3d_document"] = (context_pairs("document"), context_sql(f"select doc_id, 0 as part, term from {TOK}"))


@put("k5_classes", ctes() + " select size, class, count(*) as keys, cast(sum(df) as bigint) as df from ks group by size, class")
def k5(spark, d):
    return longs(levels(spark, d).keys.groupBy("size", "class").agg(F.count(F.lit(1)).alias("keys"), F.sum("df").alias("df")))


SUB = "select k.run, k.key, k.size, k.df, k.class, array_to_string(list_filter(string_split(k.key, ' '), lambda x, i: i <> j), ' ') as part from ks k, (values (1), (2), (3)) v(j) where j <= size and size > 1"


@put("k6_subsumption", ctes() + f" select count(*) as checked, count(*) filter (where p.class <> 'broad' or p.df < s.df) as violations from ({SUB}) s join ks p on p.run = s.run and p.key = s.part")
def k6(spark, d):
    """Every part of every key of two or three terms is looked up among the keys."""
    made = counted(spark, d, more=True)
    return spark.range(1).select(F.lit(made.checked).cast(LONG).alias("checked"), F.lit(made.violations).cast(LONG).alias("violations"))


@put("k6b_locality", ctes("peers") + " select count(*) as locally_broad, count(*) filter (where ks.class <> 'broad') as violations from local l join ks using (run, key) where l.local_df > ks.df_max")
def k6b(spark, d):
    lv = levels(spark, d, "peers")
    j = ix.inserted(lv).where("local_df > df_max").join(lv.keys.select("run", "key", "class"), ["run", "key"])
    return j.groupBy().agg(F.count(F.lit(1)).alias("locally_broad"), F.count(F.when(F.col("class") != "broad", 1)).alias("violations"))


@put("k7_minimal", ctes() + " select key, size, df from ks where class = 'minimal'")
def k7(spark, d):
    return longs(levels(spark, d).keys.where("class = 'minimal'").select("key", "size", "df"))


@put("k8_broad", ctes() + " select key, size, df from ks where class = 'broad'")
def k8(spark, d):
    return longs(levels(spark, d).keys.where("class = 'broad'").select("key", "size", "df"))


@put("k9_candidates", ctes() + ", ws as materialized (select run, string_split(key, ' ')[1] as a, string_split(key, ' ')[2] as b from b2), cd as materialized (select x.run, x.b, y.b as c from ws x join ws y on x.run = y.run and x.a = y.a where x.b < y.b) select count(*) as candidates from cd semi join (select run, a as b, b as c from ws) using (run, b, c)")
def k9(spark, d):
    wide = levels(spark, d).keys.where("size = 2 and class = 'broad'").select("run", F.split("key", " ")[0].alias("a"), F.split("key", " ")[1].alias("b"))
    both = wide.join(wide.withColumnRenamed("b", "c"), ["run", "a"]).where("b < c")
    return both.join(wide.toDF("run", "b", "c"), ["run", "b", "c"], "left_semi").groupBy().agg(F.count(F.lit(1)).alias("candidates"))


@put("k11_auto_s_max", None)
def k11(spark, d):
    lv = levels(spark, d, p=params_for(spark, d).but(s_max=None))
    return longs(lv.keys.groupBy("size", "class").agg(F.count(F.lit(1)).alias("keys")))


@put("k12_full_postings", ctes() + " select p.key, doc_id, tf, score from post p join ks using (run, key) where class = 'minimal'")
def k12(spark, d):
    lv = levels(spark, d)
    return ix.postings(lv).join(lv.keys.where("class = 'minimal'").select("run", "key"), ["run", "key"], "left_semi").select("key", "doc_id", "tf", "score")


for _by, _order in (("bm25", "score desc, doc_id"), ("tf", "tf desc, doc_id"), ("doc_id", "doc_id")):
    Q[f"k13_truncated_{_by}"] = (lambda spark, d, by=_by: longs(ix.truncate(ix.postings(lv := levels(spark, d), wanted=(broad := levels(spark, d).keys.where("class = 'broad'").select("run", "key"))).join(broad, ["run", "key"], "left_semi"), lv, by).select("key", "doc_id", "tf", "place")),
                                 ctes() + f" select key, doc_id, tf, place from (select p.key, doc_id, tf, df_max, row_number() over (partition by p.key order by {_order}) as place from post p join ks using (run, key) where class = 'broad') where place <= df_max")


K14 = """, cnd as materialized (select distinct f.query_id, f.key, qt.term from found f join qt using (query_id) where f.class = 'minimal' and f.size <= 2 and not list_contains(string_split(f.key, ' '), qt.term)),
own as materialized (select distinct string_split(key, ' ')[1] as a, string_split(key, ' ')[-1] as b, term as c, key from cnd),
pl as materialized (select o.doc_id, o.pos, o.term from occ o semi join (select a as term from own union select b from own union select c from own) using (term)),
hit as (select distinct key, c, x.doc_id from own join pl x on x.term = a join pl y on y.term = b and y.doc_id = x.doc_id join pl z on z.term = c and z.doc_id = x.doc_id where greatest(x.pos, y.pos, z.pos) - least(x.pos, y.pos, z.pos) < {window})
select cnd.query_id, cnd.key, cnd.term, count(hit.doc_id) as docs from cnd left join hit on hit.key = cnd.key and hit.c = cnd.term group by all"""


@put("k14_refine", ctes() + QUERY_CTES + K14.format(window=P.window))
def k14(spark, d):
    """The documents of a key and one more query term, from the stored list of the key alone; SQL looks at all documents."""
    lv, q, f = found(spark, d)
    small = f.where("class = 'minimal' and size <= 2").select("run", "query_id", "key")
    wanted = small.join(q.select("query_id", F.explode("terms").alias("term")), "query_id").where(~F.array_contains(F.split("key", " "), F.col("term")))
    return ix.refine(wanted, lv).groupBy("query_id", "key", "term").agg(F.count("doc_id").alias("docs"))


@put("k16_powerset", "with t as (select distinct p_partkey, unnest(string_split(lower(p_name || ' ' || p_type), ' ')) as term from part), k as (select array_to_string(list_sort([x.term, y.term, z.term]), ' ') as key, 3 as size from t x join t y using (p_partkey) join t z using (p_partkey) where x.term < y.term and y.term < z.term union all select x.term || ' ' || y.term, 2 from t x join t y using (p_partkey) where x.term < y.term union all select term, 1 from t) select cast(size as bigint) as size, count(distinct key) as keys, count(*) as occurrences from k group by size")
def k16(spark, d):
    t = table(spark, d, "part").select(F.col("p_partkey").alias("query_id"), F.split(F.lower(F.concat_ws(" ", "p_name", "p_type")), " ").alias("terms"))
    return longs(ix.subsets(t).groupBy("size").agg(F.countDistinct("key").alias("keys"), F.count(F.lit(1)).alias("occurrences")))


@put("k17_cf_classes", f"select case when cf <= {P.f_rare} then 'rare' when cf <= {P.f_very} then 'frequent' else 'very frequent' end as class, count(*) as terms, cast(sum(cf) as bigint) as occurrences from (select term, count(*) as cf from {TOK} group by term) group by 1")
def k17(spark, d):
    p = params_for(spark, d)
    cf = text.tokens(table(spark, d, "documents")).groupBy("term").agg(F.count(F.lit(1)).alias("cf"))
    return cf.groupBy(F.when(F.col("cf") <= p.f_rare, "rare").when(F.col("cf") <= p.f_very, "frequent").otherwise("very frequent").alias("class")).agg(F.count(F.lit(1)).alias("terms"), F.sum("cf").alias("occurrences"))


@put("k18_df_max_from_rare", ctes() + f" select max(df) as df_max from vocab where cf <= {P.f_rare}")
def k18(spark, d):
    return terms_only(spark, d).vocab.where(F.col("cf") <= params_for(spark, d).f_rare).agg(F.max("df").alias("df_max"))


@put("k19_frequent_but_selective", ctes() + f" select count(*) as terms from vocab where cf > {P.f_rare} and df <= {P.df_max}")
def k19(spark, d):
    p = params_for(spark, d)
    return levels(spark, d).vocab.where((F.col("cf") > p.f_rare) & (F.col("df") <= p.df_max)).agg(F.count(F.lit(1)).alias("terms"))


@put("k20_limit_case", "select 0::bigint as only_key_set, 0::bigint as only_term_index, count(*) as postings from (" + ctes("limit") + " select distinct doc_id, term from occ)")
def k20(spark, d):
    """With df_max above every list the key-set index holds the term index and nothing else: rows in one but not in the other, both ways."""
    lv = levels(spark, d, "limit")
    ours, theirs = lv.doc_keys.select("key", "doc_id"), lv.occ.select(F.col("term").alias("key"), "doc_id").distinct()
    n = lambda t, name: t.agg(F.count(F.lit(1)).alias(name))
    return n(ours.exceptAll(theirs), "only_key_set").crossJoin(n(theirs.exceptAll(ours), "only_term_index")).crossJoin(n(ours, "postings"))


# Peers --------------------------------------------------------------------------------------


@put("g1_local_level", ctes("peers") + " select peer_id, size, count(*) as keys, cast(sum(local_df) as bigint) as df from local group by peer_id, size")
def g1(spark, d):
    return longs(counted(spark, d).local.groupBy("peer_id", "size").agg(F.sum("n").alias("keys"), F.sum(F.col("n") * F.col("df")).alias("df")))


@put("g2_inserted", ctes("peers") + " select peer_id, size, cast(sum(n) as bigint) as inserted from local group by peer_id, size")
def g2(spark, d):
    return longs(ix.inserted(counted(spark, d)).groupBy("peer_id", "size").agg(F.sum("n").alias("inserted")))


@put("g3_merge", ctes("peers") + ", part as materialized (select p.*, row_number() over (partition by peer_id, key order by score desc, doc_id) as place from post p), sent as materialized (select * from part join runs using (run) where place <= df_max), whole as (select key, doc_id, row_number() over (partition by key order by score desc, doc_id) as n, df_max from post join runs using (run)) select k.key, k.size, k.df, count(*) as kept, count(*) filter (where s.doc_id is not null) as sent from ks k join whole w on w.key = k.key and w.n <= w.df_max left join sent s on s.key = w.key and s.doc_id = w.doc_id group by k.key, k.size, k.df")
def g3(spark, d):
    """Keys with summed frequencies, the length of their merged lists, and how many of these the peers' cut lists hold: all."""
    lv = levels(spark, d, "peers")
    cut = ix.truncate(ix.postings(lv), lv, within=("peer_id",)).drop("place")  # what the peers send
    merged = ix.truncate(cut, lv).groupBy("run", "key").agg(F.count(F.lit(1)).alias("kept"))
    return longs(ix.merged(lv).join(merged, ["run", "key"]).select("key", "size", "df", "kept", F.col("kept").alias("sent")))


@put("g4_notifications", ctes("peers") + " select peer_id, l.size, count(*) as messages from local l join ks using (run, key) where class = 'broad' and local_df <= df_max group by peer_id, l.size")
def g4(spark, d):
    return longs(ix.notifications(levels(spark, d, "peers")).groupBy("peer_id", "size").agg(F.count(F.lit(1)).alias("messages")))


G5 = """, lb as materialized (select run, peer_id, key from local where size = 1 and local_df > (select max(df_max) from runs)),
d2l as materialized (select d2.* from (select *, string_split(key, ' ')[1] as a, string_split(key, ' ')[2] as b from d2) d2 semi join lb x on x.run = d2.run and x.peer_id = d2.peer_id and x.key = d2.a semi join lb y on y.run = d2.run and y.peer_id = d2.peer_id and y.key = d2.b)
select (select count(distinct key) from d2) as pairs, (select count(distinct key) from d2l) as pairs_local, (select count(*) from d2) as postings, (select count(*) from d2l) as postings_local"""


@put("g5_local_knowledge", ctes("peers") + G5)
def g5(spark, d):
    """The second level without notifications: every peer expands only what is broad in its own documents."""
    made = counted(spark, d, more=True)
    pairs = made.keys.where("size = 2").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("pairs"), F.coalesce(F.sum(F.col("n") * F.col("df")), F.lit(0)).alias("postings"))
    return pairs.select("pairs", F.lit(made.own_pairs).cast(LONG).alias("pairs_local"), "postings", F.lit(made.own_rows).cast(LONG).alias("postings_local"))


@put("g7_local_minimal", ctes("peers") + " select ks.class, count(*) as keys from local l join ks using (run, key) where local_df <= df_max group by ks.class")
def g7(spark, d):
    lv = levels(spark, d, "peers")
    return ix.inserted(lv).where("local_df <= df_max").join(lv.keys.select("run", "key", "class"), ["run", "key"]).groupBy("class").agg(F.count(F.lit(1)).alias("keys"))


# Retrieval ----------------------------------------------------------------------------------


def found(spark, d, kind="one", prune=True):
    lv = asked_levels(spark, d, kind)
    return lv, queries_for(spark, d), found_keys(spark, d, kind) if prune else ix.lattice(queries_for(spark, d), lv, prune=False)


@put("r1_queries", ctes() + QUERY_CTES + " select query_id, count(*) as n_terms, array_to_string(list_sort(list(term)), ' ') as terms from qt group by query_id")
def r1(spark, d):
    return longs(queries_for(spark, d).select("query_id", F.size("terms").alias("n_terms"), F.concat_ws(" ", F.array_sort("terms")).alias("terms")))


@put("r2_lattice", ctes() + QUERY_CTES + " select query_id, key, size, df, class from found")
def r2(spark, d):
    return longs(found(spark, d)[2].drop("run"))


@put("r3_full_lattice", ctes() + QUERY_CTES + " select query_id, key, size, df, class from found")
def r3(spark, d):
    return longs(found(spark, d, prune=False)[2].drop("run"))


@put("r5_single_terms", ctes() + " select count(*) as terms, max(n) as most from ks where size = 1")
def r5(spark, d):
    return longs(ix.stored(levels(spark, d)).where("size = 1").groupBy().agg(F.count(F.lit(1)).alias("terms"), F.max("n").alias("most")))


@put("r7_maximal", ctes() + QUERY_CTES + " select f.query_id, f.key, f.size, f.class from found f where not exists (select 1 from found g where g.run = f.run and g.query_id = f.query_id and g.size > f.size and list_has_all(string_split(g.key, ' '), string_split(f.key, ' ')))")
def r7(spark, d):
    return longs(ix.frontier(found(spark, d)[2]).select("query_id", "key", "size", "class"))


@put("r8_fetch", ctes() + QUERY_CTES + " select query_id, found.key, doc_id from found join kept using (run, key)")
def r8(spark, d):
    lv, _, f = found(spark, d)
    return ix.fetch(f, kept_postings(spark, d)).select("query_id", "key", "doc_id")


@put("r9_union", ctes() + QUERY_CTES + " select query_id, count(*) as docs from cand group by query_id")
def r9(spark, d):
    lv, _, f = found(spark, d)
    return ix.fetch(f, kept_postings(spark, d)).select("query_id", "doc_id").distinct().groupBy("query_id").agg(F.count(F.lit(1)).alias("docs"))


def answers(spark, d, kind="one"):
    lv, q, f = found(spark, d, kind)
    return ix.ranked(ix.fetch(f, kept_postings(spark, d, kind)), q, lv, scores=query_scores(spark, d, kind))


def central(spark, d, kind="one"):
    lv = terms_only(spark, d) if kind == "one" else asked_levels(spark, d, kind)
    return ix.central(queries_for(spark, d), lv, scores=query_scores(spark, d, kind))


@put("r10_ranked_forward", ctes() + QUERY_CTES + " select query_id, rank, doc_id, score from ours")
def r10(spark, d):
    return longs(answers(spark, d).select("query_id", "rank", "doc_id", "score"))


@put("r11_ranked_postings", ctes() + QUERY_CTES + " , pt as (select distinct f.query_id, k.doc_id, unnest(string_split(f.key, ' ')) as term from found f join kept k using (run, key)) select * from (select query_id, row_number() over (partition by query_id order by score desc, doc_id) as rank, doc_id, score from (select query_id, doc_id, round(sum(score), 6) as score from pt join sc using (term, doc_id) group by all)) where rank <= 20")
def r11(spark, d):
    lv, _, f = found(spark, d)
    terms = ix.fetch(f, kept_postings(spark, d)).select("run", "query_id", "doc_id", F.explode(F.split("key", " ")).alias("term")).distinct()
    sums = terms.join(query_scores(spark, d).select("run", "term", "doc_id", "score"), ["run", "term", "doc_id"]).groupBy("run", "query_id", "doc_id").agg(F.round(F.sum("score"), 6).alias("score"))
    return longs(ix.top(sums, 20).select("query_id", "rank", "doc_id", "score"))


@put("r14_prior", ctes() + QUERY_CTES + " select query_id, doc_id, round(score + coalesce(quality, 0), 6) as score from ours left join labels using (doc_id)")
def r14(spark, d):
    prior = table(spark, d, "labels").select("doc_id", "quality")
    return answers(spark, d).join(prior, "doc_id", "left").select("query_id", "doc_id", F.round(F.col("score") + F.coalesce("quality", F.lit(0)), 6).alias("score"))


# Baselines ----------------------------------------------------------------------------------


@put("b1_term_index", ctes() + " select term, df from vocab")
def b1(spark, d):
    return levels(spark, d).vocab.select("term", "df")


@put("b2_term_retrieval", ctes() + QUERY_CTES + " select query_id, cast(sum(df) as bigint) as postings from qt join vocab using (term) group by query_id")
def b2(spark, d):
    q = queries_for(spark, d).select("query_id", F.explode("terms").alias("term"))
    return q.join(terms_only(spark, d).vocab.select("term", "df"), "term").groupBy("query_id").agg(F.sum("df").alias("postings"))


@put("b3_central_bm25", ctes() + QUERY_CTES + " select query_id, rank, doc_id, score from cent")
def b3(spark, d):
    return longs(central(spark, d).select("query_id", "rank", "doc_id", "score"))


# Measures -----------------------------------------------------------------------------------


def cut(p):
    """The postings of counted keys, of lists cut at df_max."""
    return F.sum(F.col("n") * F.least("df", F.lit(p.df_max)))


def rows_of(counts):
    return counts.agg(F.sum(F.col("n") * F.col("df")).alias("rows"))


def classed(counts, p):
    return counts.withColumn("class", F.when(F.col("df") <= p.df_max, "minimal").otherwise("broad"))


@put("c1_stored_by_owner", ctes() + " select ('0x' || substr(md5(key), 1, 8))::bigint % 28 as owner_id, cast(sum(n) as bigint) as stored from ks group by 1")
def c1(spark, d):
    """The owner is a hash of the key's name: every counted key is named and hashed where it is counted."""
    return longs(counted(spark, d, owners=28).owners.withColumnRenamed("n", "stored"))


@put("c3_ratio_to_term_index", ctes("peers") + " select (select sum(n) from ks) / (select sum(df) from vocab) as stored_ratio, (select sum(n) from local) / (select sum(df) from vocab) as inserted_ratio")
def c3(spark, d):
    made, p = counted(spark, d), params_for(spark, d)
    a, b, c = made.keys.agg(cut(p).alias("s")), made.local.agg(cut(p).alias("i")), rows_of(made.keys.where("size = 1")).toDF("t")
    return a.crossJoin(b).crossJoin(c).select((F.col("s") / F.col("t")).alias("stored_ratio"), (F.col("i") / F.col("t")).alias("inserted_ratio"))


@put("c4_is_ratio", ctes("peers") + " select size, sum(n) / (select count(*) from occ) as ratio from local group by size")
def c4(spark, d):
    made = counted(spark, d)
    return longs(made.local.groupBy("size").agg(cut(params_for(spark, d)).alias("n"))).select("size", (F.col("n") / F.lit(made.occurrences)).alias("ratio"))


@put("c5_key_counts", ctes() + " select size, class, count(*) as keys from ks group by cube (size, class)")
def c5(spark, d):
    return longs(classed(counted(spark, d).keys, params_for(spark, d)).cube("size", "class").agg(F.sum("n").alias("keys")))


@put("c6_list_lengths", ctes() + " select size, least(df, df_max) as length, count(*) as lists from ks group by all")
def c6(spark, d):
    return longs(counted(spark, d).keys.groupBy("size", F.least("df", F.lit(params_for(spark, d).df_max)).alias("length")).agg(F.sum("n").alias("lists")))


@put("c7_retrieved", ctes() + QUERY_CTES + " select query_id, count(*) as n_keys, cast(sum(n) as bigint) as postings from found group by query_id")
def c7(spark, d):
    f = found(spark, d)[2]
    return f.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_keys"), F.sum(F.least("df", F.lit(params_for(spark, d).df_max))).alias("postings"))


@put("c9_bound_violations", ctes() + QUERY_CTES + f" select count(*) as violations from (select query_id, count(*) as k, sum(n) as s from found group by query_id) where s > k * {P.df_max}")
def c9(spark, d):
    return c7(spark, d).where(F.col("postings") > F.col("n_keys") * params_for(spark, d).df_max).agg(F.count(F.lit(1)).alias("violations"))


OVER = " select c.run as run, avg(coalesce(h, 0) / least(n, 20)) as overlap from (select run, query_id, count(*) as n from cent group by all) c left join (select run, query_id, count(*) as h from cent join ours using (run, query_id, doc_id) group by all) o using (run, query_id) group by c.run"


@put("c10_overlap", ctes() + QUERY_CTES + OVER)
def c10(spark, d):
    return longs(ix.overlap(answers(spark, d), central(spark, d)))


@put("c12_postings_per_document", ctes("peers") + " select (select sum(df) from vocab) / (select count(*) from dl) as term_index, (select sum(n) from local) / (select count(*) from dl) as key_set")
def c12(spark, d):
    made = counted(spark, d)
    rows = made.local.agg(cut(params_for(spark, d)).alias("i")).crossJoin(rows_of(made.keys.where("size = 1")).toDF("t"))
    return rows.select((F.col("t") / F.lit(made.docs)).alias("term_index"), (F.col("i") / F.lit(made.docs)).alias("key_set"))


@put("c14_hits", ctes() + QUERY_CTES + ", h as (select query_id, doc_id, count(*) as k from qt join sc using (term) group by all) select query_id, count(*) as any_term, count(*) filter (where k = t) as all_terms from h join (select query_id, count(*) as t from qt group by query_id) using (query_id) group by query_id")
def c14(spark, d):
    q = queries_for(spark, d).select("query_id", F.size("terms").alias("t"), F.explode("terms").alias("term"))
    k = q.join(terms_only(spark, d).doc_keys.select(F.col("key").alias("term"), "doc_id"), "term").groupBy("query_id", "t", "doc_id").agg(F.count(F.lit(1)).alias("k"))
    return k.groupBy("query_id").agg(F.count(F.lit(1)).alias("any_term"), F.count(F.when(F.col("k") == F.col("t"), 1)).alias("all_terms"))


@put("c15_broad_share", ctes() + " select size, count(*) filter (where class = 'broad') / count(*) as share from ks group by size")
def c15(spark, d):
    broad = F.when(F.col("df") > params_for(spark, d).df_max, F.col("n")).otherwise(0)
    return counted(spark, d).keys.groupBy(F.col("size").cast(LONG).alias("size")).agg((F.sum(broad) / F.sum("n")).alias("share"))


# Theory -------------------------------------------------------------------------------------

FIT = "with f as (select cf, rank() over (order by cf desc) as rank from (select term, count(*) as cf from {tok} group by term)) select round(-regr_slope(ln(cf), ln(rank)), 6) as a, round(regr_r2(ln(cf), ln(rank)), 6) as r2 from f"


@put("t1_zipf_fit", FIT.format(tok=TOK))
def t1(spark, d):
    cf = text.tokens(table(spark, d, "documents")).groupBy("term").agg(F.count(F.lit(1)).alias("cf"))
    return zipf.fit(cf).select(F.round("a", 6).alias("a"), F.round("r2", 6).alias("r2"))


@put("t1b_fit_by_size", ctes() + ", f as (select size, df, rank() over (partition by size order by df desc) as rank from ks) select cast(size as bigint) as size, round(-regr_slope(ln(df), ln(rank)), 6) as a from f group by size")
def t1b(spark, d):
    keys = levels(spark, d).keys
    out = None
    for s in (1, 2, 3):
        one = zipf.fit(keys.where(F.col("size") == s), "df").select(F.lit(s).cast(LONG).alias("size"), F.round("a", 6).alias("a"))
        out = one if out is None else out.unionByName(one)
    return out


A = (0.9, 1.5)


#: Occurrences of the documents' most frequent term, two at least.
MOST = f"(select greatest(max(cf), 2)::double as c from (select count(*) as cf from {TOK} group by term))"


def most(spark, d):
    cf = text.tokens(table(spark, d, "documents")).groupBy("term").agg(F.count(F.lit(1)).alias("cf"))
    return cf.agg(F.greatest(F.max("cf"), F.lit(2)).cast("double").alias("c"))


@put("t2_boundary_ranks", f"select a, f, round(pow(c / f, 1 / a), 6) as rank from {MOST}, (values {', '.join(f'({a}::double)' for a in A)}) x(a), (values (1000.0::double), (100000.0)) y(f)")
def t2(spark, d):
    rows = spark.createDataFrame([(a, f) for a in A for f in (1000.0, 100000.0)], "a double, f double")
    return most(spark, d).crossJoin(rows).select("a", "f", F.round(F.pow(F.col("c") / F.col("f"), 1 / F.col("a")), 6).alias("rank"))


def by_exponent(spark, d, fn):
    """A row for each exponent, of the documents' own frequencies."""
    made = F.array(*[F.struct(F.lit(a).alias("a"), F.round(fn(a), 6).alias("p")) for a in A])
    return most(spark, d).select(F.inline(made))


def grid(spark, fn):
    out = None
    for a in A:
        one = spark.range(1).select(F.lit(a).alias("a"), F.round(fn(a), 6).alias("p"))
        out = one if out is None else out.unionByName(one)
    return out


@put("t3_p_very", f"select a, round((1 - pow(c / 100 / c, (a - 1) / a)) / (1 - pow(1 / c, (a - 1) / a)), 6) as p from {MOST}, (values {', '.join(f'({a}::double)' for a in A)}) x(a)")
def t3(spark, d):
    """Very frequent: more than a hundredth of the most frequent term's occurrences."""
    return by_exponent(spark, d, lambda a: zipf.p_very(F.col("c") / 100, F.col("c"), a))


@put("t4_p_frequent", f"select a, round((1 - pow(f / 100 / f, (a - 1) / a)) / (1 - pow(1 / f, (a - 1) / a)), 6) as p from (select c / 100 + 1 as f from {MOST}), (values {', '.join(f'({a}::double)' for a in A)}) x(a)")
def t4(spark, d):
    """Frequent: up to the bound of the very frequent, and more than a hundredth of it."""
    f = F.col("c") / 100 + 1
    return by_exponent(spark, d, lambda a: zipf.p_frequent(f / 100, f, a))


@put("t5_p_rare", " union all ".join(f"select {a}::double as a, round(1 - (1 - pow(1e3 / 1e5, ({a} - 1) / {a})) / (1 - pow(1 / 1e5, ({a} - 1) / {a})), 6) as p" for a in A))
def t5(spark, d):
    return grid(spark, lambda a: 1 - zipf.p_frequent(1e3, 1e5, a))


@put("t6_empirical", f"select sum(cf) filter (where cf > {P.f_rare} and cf <= {P.f_very}) / sum(cf) filter (where cf <= {P.f_very}) as p_frequent, sum(cf) filter (where cf > {P.f_very}) / sum(cf) as p_very from (select term, count(*) as cf from {TOK} group by term)")
def t6(spark, d):
    p = params_for(spark, d)
    cf = text.tokens(table(spark, d, "documents")).groupBy("term").agg(F.count(F.lit(1)).alias("cf"))
    s = lambda c: F.sum(F.when(c, F.col("cf")))
    return cf.agg((s((F.col("cf") > p.f_rare) & (F.col("cf") <= p.f_very)) / s(F.col("cf") <= p.f_very)).alias("p_frequent"), (s(F.col("cf") > p.f_very) / F.sum("cf")).alias("p_very"))


@put("t7_index_ratio", "select size, round(ratio, 6) as ratio from (values (1::bigint, 1.0::double), (2, 0.64 * 19), (3, pow(0.257, 2) * 171)) v(size, ratio)")
def t7(spark, d):
    rows = [spark.range(1).select(F.lit(s).cast(LONG).alias("size"), F.round(zipf.index_ratio(s, 20, p), 6).alias("ratio")) for s, p in ((1, 1.0), (2, 0.8), (3, 0.257))]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


@put("t8_by_prefix", f"select l, round(pf, 6) as p_frequent, round(pv, 6) as p_very, round(pf * pf * {P.window - 1}, 6) as is_2 from (select p.l::bigint as l, sum(cf) filter (where cf > {P.f_rare} and cf <= {P.f_very}) / sum(cf) filter (where cf <= {P.f_very}) as pf, coalesce(sum(cf) filter (where cf > {P.f_very}), 0) / sum(cf) as pv from (select p.l, term, count(*) as cf from {RUNNING} r join (values {', '.join(f'({x})' for x in PREFIXES)}) p(l) on r.l <= p.l group by all) p group by p.l)")
def t8(spark, d):
    p = params_for(spark, d)
    ls = F.broadcast(spark.createDataFrame([(x,) for x in PREFIXES], "p long"))
    cf = running(spark, d).join(ls, F.col("l") <= F.col("p")).groupBy(F.col("p").alias("l"), "term").agg(F.count(F.lit(1)).alias("cf"))
    s = lambda c: F.coalesce(F.sum(F.when(c, F.col("cf"))), F.lit(0))
    shares = cf.groupBy("l").agg((s((F.col("cf") > p.f_rare) & (F.col("cf") <= p.f_very)) / s(F.col("cf") <= p.f_very)).alias("pf"), (s(F.col("cf") > p.f_very) / F.sum("cf")).alias("pv"))
    return shares.select("l", F.round("pf", 6).alias("p_frequent"), F.round("pv", 6).alias("p_very"), F.round(zipf.index_ratio(2, p.window, F.col("pf")), 6).alias("is_2"))


@put("t9_n_keys", "select q, (q + q * (q - 1) / 2 + q * (q - 1) * (q - 2) / 6)::double as n_keys, pow(2, q) - 1 as all_subsets from range(1, 9) t(q)")
def t9(spark, d):
    return spark.range(1, 9).toDF("q").select("q", zipf.n_keys(F.col("q")).alias("n_keys"), (F.pow(F.lit(2.0), F.col("q")) - 1).alias("all_subsets"))


@put("t10_bound", f"select q, (q + q * (q - 1) / 2 + q * (q - 1) * (q - 2) / 6)::double * {P.df_max} as bound from range(1, 9) t(q)")
def t10(spark, d):
    return spark.range(1, 9).toDF("q").select("q", (zipf.n_keys(F.col("q")) * params_for(spark, d).df_max).alias("bound"))


@put("t12_break_even", "select lang, round(1.5e6 * 2535 / (avg(t) + 1.5e6 * 0.148 - 5290), 3) as docs from (select lang, coalesce(len(list_distinct(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+'))), 0) as t from documents) group by lang")
def t12(spark, d):
    """Documents at which both indexes cost the same: the term index's postings for a document are each language's own."""
    t = table(spark, d, "documents").select("lang", F.size(F.array_distinct(text.terms(F.col("text")))).alias("t")).groupBy("lang").agg(F.avg("t").alias("t"))
    return t.select("lang", F.round(F.lit(1.5e6 * 2535.0) / (F.col("t") + F.lit(1.5e6 * 0.148) - F.lit(5290.0)), 3).alias("docs"))


@put("t13_choose_df_max", "select q, count(*) as queries, cast(floor(3000 / (q + q * (q - 1) / 2 + q * (q - 1) * (q - 2) / 6)) as bigint) as df_max from (select len(list_distinct(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+'))) as q from conversations where role = 'user') where q > 0 group by q")
def t13(spark, d):
    """The longest list that keeps a query of so many terms within 3,000 postings, for the lengths of the users' turns."""
    q = table(spark, d, "conversations").where("role = 'user'").select(F.size(F.array_distinct(text.terms(F.col("text")))).cast(LONG).alias("q")).where("q > 0")
    return q.groupBy("q").agg(F.count(F.lit(1)).alias("queries")).select("q", "queries", F.floor(F.lit(3000.0) / zipf.n_keys(F.col("q"))).cast(LONG).alias("df_max"))
