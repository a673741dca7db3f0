"""Document fingerprints: bottom-k sketches of word-shingle hashes, with DataFrame functions alone.

A sketch is the ascending array of the k lowest of a text's distinct shingle
hashes.  Sketches of parts merge into the sketch of the whole; two sketches
estimate resemblance and containment, one the number of distinct shingles.

Words are runs without ASCII white space; a text of fewer than ``width`` words
has one shingle of all of them, a text without words (or null) none.  Two
empty sketches resemble each other fully, an empty and another not at all.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from vagueregion.session import stored

#: Hashes in a sketch: a standard error of at most 0.045 for a resemblance.
K = 128
#: Words in a shingle.
WIDTH = 5


def word_hashes(text: Column) -> Column:
    return F.transform(F.filter(F.split(text, "[\\x20\\x09-\\x0D]+"), lambda w: w != ""), lambda w: F.xxhash64(w))


def shingle_hashes(words: Column, width: int = WIDTH) -> Column:
    """Hashes of all shingles of an array column of word hashes; give a column, not an expression, as it is read often."""
    n = F.size(words)
    windows = F.transform(F.sequence(F.lit(0), n - width), lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(width)]))
    return F.when(n >= width, windows).when(n > 0, F.array(F.xxhash64(words))).otherwise(F.array().cast("array<long>"))


def sketch(hashes: Column, k: int = K) -> Column:
    return F.slice(F.sort_array(F.array_distinct(hashes)), 1, k)


def merge(a: Column, b: Column, k: int = K) -> Column:
    """The sketch of the union."""
    return F.slice(F.sort_array(F.array_union(a, b)), 1, k)


def merge_all(sketches: Column, k: int = K) -> Column:
    """The sketch of the union of an array of sketches."""
    return sketch(F.flatten(sketches), k)


def resemblance(a: Column, b: Column, k: int = K) -> Column:
    """Estimated Jaccard similarity of the shingle sets behind two sketches."""
    union = merge(a, b, k)
    both = F.size(F.array_intersect(F.array_intersect(a, b), union))
    return F.when(F.size(union) == 0, F.lit(1.0)).otherwise(both / F.size(union))


def distinct_count(a: Column, k: int = K) -> Column:
    """Estimated number of distinct shingles: exact below k, else from the k-th lowest hash."""
    top = (F.element_at(a, k).cast("double") + F.lit(2.0**63)) / F.lit(2.0**64)
    return F.when(F.size(a) < k, F.size(a).cast("double")).otherwise(F.lit(k - 1.0) / top)


def containment(a: Column, b: Column, k: int = K) -> Column:
    """Estimated share of a's shingles that b has too."""
    both = resemblance(a, b, k) * distinct_count(merge(a, b, k), k)
    return F.when(F.size(a) == 0, F.lit(1.0)).otherwise(F.least(F.lit(1.0), both / distinct_count(a, k)))


def as_string(a: Column) -> Column:
    return F.base64(F.unhex(F.array_join(F.transform(a, lambda x: F.lpad(F.hex(x), 16, "0")), "")))


def next_keys(keys: DataFrame, order: list[str]) -> DataFrame:
    """Each distinct row of ``keys`` with the one that follows it in order (n_<column>); the first follows the last.

    Range partitions are put in order side by side; only one row a partition meets the others.
    """
    placed = stored(keys.distinct().repartitionByRange(*order).withColumn("__p", F.spark_partition_id()), "ordered-keys")
    whole = F.struct(*keys.columns)
    firsts = placed.groupBy("__p").agg(F.min_by(whole, F.struct(*order)).alias("__first"))
    w = W.orderBy("__p")  # one row a partition
    after = firsts.select("__p", F.coalesce(F.lead("__first").over(w), F.first("__first").over(w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing))).alias("__after"))
    led = placed.withColumn("__next", F.lead(whole).over(W.partitionBy("__p").orderBy(*order))).join(after, "__p")
    return led.withColumn("__next", F.coalesce("__next", "__after")).select(*keys.columns, *[F.col(f"__next.{c}").alias(f"n_{c}") for c in keys.columns])


def fingerprint(docs: DataFrame, key: str = "doc_id", text: str = "text", k: int = K, width: int = WIDTH) -> DataFrame:
    """Key and sketch of each text."""
    words = docs.select(key, word_hashes(F.coalesce(F.col(text), F.lit(""))).alias("__w"))
    return words.select(key, sketch(shingle_hashes(F.col("__w"), width), k).alias("sketch"))


def fingerprint_edits(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Fingerprints of each text, of its edit, and their likeness.

    The edit replaces the last quarter (rounded down) of the code points by the first as many of the next document's.
    Next is by ascending id (null first), then text hash; repeated rows count once as neighbours and all get results.
    """
    nothing = F.lit(-(2**63))  # stands for a null id
    own = docs.select(F.coalesce(F.col(key).cast("long"), nothing).alias("d"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("x")).select("d", F.xxhash64("x").alias("t"), "x")
    keys = own.select("d", "t", F.char_length("x").cast("long").alias("n"))
    order = next_keys(keys, ["d", "t"])
    # a document sends to the one before it: the head that is needed, and its sketch
    # both joins read the texts by (d, t), so one exchange of them serves both
    heads = own.join(order.select(F.col("n_d").alias("d"), F.col("n_t").alias("t"), F.col("d").alias("to_d"), F.col("t").alias("to_t"), F.col("n").alias("to_n")), ["d", "t"])
    heads = heads.select("to_d", "to_t", F.substring("x", F.lit(1), F.floor(F.col("to_n") / 4).cast("int")).alias("head"), word_hashes(F.col("x")).alias("w"))
    heads = heads.select("to_d", "to_t", "head", sketch(shingle_hashes(F.col("w"))).alias("next_sketch")).dropDuplicates(["to_d", "to_t"])
    both = own.join(heads, (own.d == heads.to_d) & (own.t == heads.to_t)).withColumn("n", F.char_length("x"))
    both = both.select(F.nullif(F.col("d"), nothing).alias(key), F.col("n").cast("long").alias("n_chars"), "x", F.concat(F.substring("x", F.lit(1), F.col("n") - F.floor(F.col("n") / 4).cast("int")), F.col("head")).alias("y"), "next_sketch")
    hashed = both.select(key, "n_chars", F.sha2("y", 256).alias("edited_sha256"), word_hashes(F.col("x")).alias("wx"), word_hashes(F.col("y")).alias("wy"), "next_sketch")
    made = hashed.select(key, "n_chars", "edited_sha256", sketch(shingle_hashes(F.col("wx"))).alias("a"), sketch(shingle_hashes(F.col("wy"))).alias("b"), "next_sketch")
    return made.select(key, "n_chars", "edited_sha256", as_string(F.col("a")).alias("fingerprint"), as_string(F.col("b")).alias("edited_fingerprint"), resemblance(F.col("a"), F.col("b")).alias("near_edited"), resemblance(F.col("a"), F.col("next_sketch")).alias("near_next"))
