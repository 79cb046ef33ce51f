"""Text preparation: tokens, stop words, very frequent terms, peers, sentence and block contexts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TOKEN = r"[\p{L}\p{N}]+"


def terms(text: Column) -> Column:
    """Lower-case runs of letters and digits, in order; null has none."""
    return F.coalesce(F.regexp_extract_all(F.lower(text), F.lit(TOKEN), F.lit(0)), F.array().cast("array<string>"))


def arrays(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, terms): one row for each document; no shuffle."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), terms(F.col(text_col)).alias("terms"))


def tokens(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, pos, term)."""
    return arrays(docs, id_col, text_col).select("doc_id", F.posexplode("terms").alias("pos", "term"))


LANGUAGES = {"en": "english", "de": "german", "fr": "french", "es": "spanish"}


def stop_words(languages: tuple[str, ...] = tuple(LANGUAGES)) -> dict[str, frozenset[str]]:
    """Spark's own lists of function words, by language code; read from its files, or by its API where these are elsewhere."""
    import glob
    import os
    import zipfile

    import pyspark

    home = os.environ.get("SPARK_HOME") or os.path.dirname(pyspark.__file__)
    for jar in glob.glob(os.path.join(home, "jars", "spark-mllib_*.jar")):
        with zipfile.ZipFile(jar) as z:
            return {code: frozenset(z.read(f"org/apache/spark/ml/feature/stopwords/{LANGUAGES[code]}.txt").decode().lower().split()) for code in languages}
    from pyspark.ml.feature import StopWordsRemover

    return {code: frozenset(w.lower() for w in StopWordsRemover.loadDefaultStopWords(LANGUAGES[code])) for code in languages}


def without_stop_words(words: Column, lang: Column, lists: dict[str, frozenset[str]]) -> Column:
    """An array of words without those on the list of its language; the lists are literals, tested by hash."""
    out = words
    for code, stop in lists.items():
        gone = sorted(stop)
        out = F.when(lang == code, F.filter(words, lambda w: ~w.isin(gone))).otherwise(out)  # noqa: B023 - called at once
    return out


def stemmed(words: DataFrame) -> DataFrame:
    """(doc_id, terms) with stems for terms: each distinct word is stemmed once and joined back to its occurrences."""
    from keyset.functions.stem import stem

    occ = words.select("doc_id", F.posexplode("terms").alias("pos", "term"))
    stems = occ.select("term").distinct().withColumn("stem", stem("term"))
    back = occ.join(stems, "term").groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "stem"))), lambda x: x["stem"]).alias("stems"))
    return words.join(back, "doc_id", "left").select("doc_id", F.coalesce("stems", F.col("terms")).alias("terms"))


def prepared(docs: DataFrame, stop: tuple[str, ...] = (), stem: bool = False, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """(doc_id, terms): tokens, without the stop words of the languages asked for, stemmed if asked for."""
    words = terms(F.col(text_col))
    if stop:
        lang = F.col(lang_col) if lang_col in docs.columns else F.lit(stop[0])
        words = without_stop_words(words, lang, stop_words(stop))
    out = docs.select(F.col(id_col).cast("long").alias("doc_id"), words.alias("terms"))
    return stemmed(out) if stem else out


def contexts(docs: DataFrame, how: str, window: int, rows: bool = False) -> DataFrame:
    """(doc_id, part, pos, term): parts that keys may not cross (block, sentence, paragraph, document).

    With ``rows`` (doc_id, part, terms) of whole documents, a row for each.
    """
    if rows and how == "document":
        return arrays(docs).select("doc_id", F.lit(0).alias("part"), "terms")
    if how in ("sentence", "paragraph"):
        cut = r"[.!?]+" if how == "sentence" else r"\n+"
        parts = docs.select("doc_id", F.posexplode(F.split("text", cut)).alias("part", "piece"))
        return parts.select("doc_id", "part", F.posexplode(terms(F.col("piece"))).alias("pos", "term"))
    occ = tokens(docs)
    part = F.floor(F.col("pos") / window) if how == "block" else F.lit(0)
    return occ.select("doc_id", part.cast("int").alias("part"), "pos", "term")


def owner(key: Column, n: int) -> Column:
    """The peer that keeps a key: a hash of the key modulo the number of peers."""
    return F.pmod(F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long"), F.lit(n)).cast("int")
