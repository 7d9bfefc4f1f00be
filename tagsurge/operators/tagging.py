"""Tags from texts, columns and vectors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Dictionaries up to so many bytes are shipped to all tasks; larger ones are joined by a shuffle.
BROADCAST_BYTES = 64 << 20


def bounded_broadcast(df: DataFrame, *columns: str) -> DataFrame:
    """A broadcast hint, only where the columns' measured size allows it."""
    size = df.agg(F.coalesce(F.sum(sum((F.octet_length(F.col(c).cast("string")) for c in columns), F.lit(16))), F.lit(0))).first()[0]
    return F.broadcast(df) if size <= BROADCAST_BYTES else df


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), "[ \\t\\n\\r]+"), lambda w: w != "")


def phrase_runs(text: Column, max_len: int) -> list[Column]:
    """Arrays of all runs of 1, 2, .. max_len words. Each is the one before with the next word zipped
    on, so a text's words are split once an array and not once a word."""
    w = words(text)
    runs = [w]
    for n in range(2, max_len + 1):
        runs.append(F.zip_with(runs[-1], F.slice(w, n, 1 << 30), lambda x, y: F.concat(x, F.lit(" "), y)))
    return [runs[0], *[F.array_compact(r) for r in runs[1:]]]


def phrases(text: Column, max_len: int) -> Column:
    """All distinct runs of 1 to ``max_len`` words, joined by spaces."""
    return F.array_distinct(F.concat(*phrase_runs(text, max_len)))


def tag_entities(docs: DataFrame, gazetteer: DataFrame, max_len: int = 4, key: str = "doc", text: str = "text") -> DataFrame:
    """(doc, tags): phrases of the whole text that are in the gazetteer (phrase, lower-cased); longest runs of max_len words."""
    found = docs.select(F.col(key).alias("doc"), F.explode(phrases(F.col(text), max_len)).alias("phrase"))
    known = bounded_broadcast(gazetteer.select("phrase").distinct(), "phrase")
    return found.join(known, "phrase").groupBy("doc").agg(F.array_sort(F.collect_set("phrase")).alias("tags"))


def add_tags(tagged: DataFrame, more: DataFrame) -> DataFrame:
    """Tagged documents with the tags of (doc, tags) added; documents without any keep theirs."""
    extra = more.select("doc", F.col("tags").alias("more"))
    return tagged.join(extra, "doc", "left").withColumn("tags", F.array_distinct(F.concat("tags", F.coalesce("more", F.array().cast("array<string>"))))).drop("more")


def extract_hashtags(text: Column) -> Column:
    """Distinct #words, lower-cased, without the sign."""
    return F.array_distinct(F.transform(F.regexp_extract_all(text, F.lit("#(\\w+)"), 1), F.lower))


def category_tags(df: DataFrame, columns: list[str]) -> Column:
    """Taxonomy columns as tags, named by their column."""
    return F.array_compact(F.array(*[F.concat(F.lit(f"{c}:"), F.col(c).cast("string")) for c in columns]))


def classify_tags(vectors: DataFrame, centroids: DataFrame) -> DataFrame:
    """(vec_id, tag): the label whose centroid is nearest by inner product; ties to the smaller label.
    Centroids (label, centre) are as many as there are classes and are measured before shipping."""
    near = bounded_broadcast(centroids.select(F.col("label").alias("_class"), "centre"), "_class", "centre")
    dot = F.aggregate(F.zip_with("embedding", "centre", lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    scored = vectors.join(near, F.size("embedding") == F.size("centre")).select("vec_id", F.struct(F.round(dot, 6).alias("fit"), (-F.col("_class")).alias("minus")).alias("s"))
    return scored.groupBy("vec_id").agg((-F.max("s")["minus"]).alias("tag"))


def block_tags(tagged: DataFrame, blocked: list[str]) -> DataFrame:
    """Unwanted tags are taken out of every document."""
    return tagged.withColumn("tags", F.array_except("tags", F.array(*map(F.lit, blocked)).cast("array<string>")))
