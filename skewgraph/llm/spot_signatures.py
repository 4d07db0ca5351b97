"""Document fingerprints from spot signatures, in DataFrame functions only.

A signature is a common word (the anchor) with the next two content words behind it;
common words in between are skipped.  A fingerprint is the sorted set of signature hashes,
eight hex digits each.  Two fingerprints are as like as the Jaccard similarity of their
sets, and 0 under ``LEAST``; sets are partitioned by length, and pairs that their lengths
rule out are not compared.  Stretches of 120 characters or more without an anchor (tables, codes), and those
that begin or end a text, add their pairs of neighbouring words.  A signature depends on its
own stretch only, so an edit leaves those of all other passages as they are.  Texts without
any chain or pair have one signature.

Null texts read as empty; two empty texts are equal (likeness 1).  In the order of
descending doc_id, null ids come last and repeated ids are ordered by a hash of the text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

# Frequent function words of English, German, French and Spanish.
ANCHORS = "the a an is was are of and to in that der die das und ist ein eine den le la les un une est et de des el los las una es que y en".split()
STOPWORDS = [*ANCHORS, *"for on with as by this it be at from or have has had not do there zu von mit auf für im sich nicht auch dem du dans pour qui par sur au ce il elle del por con para se su al como no lo".split()]
CHAIN = 2
COARSE = 256
SPARSE = 120  # characters without an anchor from which a stretch adds its pairs of words
LEAST = 0.05  # likeness below which two fingerprints count as unlike


def chains(text: Column) -> Column:
    """Array of the anchored chains of ``text`` and the pairs of its stretches without an
    anchor, repeats included."""
    norm = F.concat(F.lit(" "), F.regexp_replace(F.lower(text), r"[^\p{L}\p{N}]+", " "), F.lit(" "))
    # arrays of one hold steps that are used more than once, so each is computed once
    once = lambda value, step: F.get(F.transform(F.array(value), step), 0)
    return once(norm, lambda t: once(F.concat(_anchored(t), _pairs(t)), lambda c: F.when(F.size(c) > 0, c).otherwise(F.array(t))))


def _anchored(norm: Column) -> Column:
    skip = "(?:(?:" + "|".join(STOPWORDS) + ") )*+"
    found = F.regexp_extract_all(norm, F.lit("(?= ((?:" + "|".join(ANCHORS) + ")" + f" {skip}[^ ]+" * CHAIN + ") )"), F.lit(1))
    inner = " (?:" + "|".join(STOPWORDS) + ")(?= )"
    return F.transform(found, lambda c: F.regexp_replace(c, inner, ""))


def _pairs(norm: Column) -> Column:
    # both ends are marked by a character that ``norm`` cannot hold; no pair reaches over an anchor
    stretches = F.split(F.concat(F.lit("\x01"), norm, F.lit("\x01")), " (?:" + "|".join(ANCHORS) + ")(?= )")
    bare = F.filter(stretches, lambda s: (F.length(s) >= SPARSE) | s.contains("\x01"))
    return F.flatten(F.transform(bare, lambda s: F.regexp_extract_all(s, F.lit("(?= ([^ \x01]+ [^ \x01]+)(?: |$))"), F.lit(1))))


def signature_set(text: Column) -> Column:
    """Sorted distinct signature hashes (array<int>)."""
    return F.array_sort(F.array_distinct(F.transform(chains(text), lambda c: F.hash(c))))


def as_string(signatures: Column) -> Column:
    return F.array_join(F.transform(signatures, lambda s: F.lpad(F.lower(F.hex(s.cast("long").bitwiseAND(F.lit(0xFFFFFFFF)))), 8, "0")), "")


def length_class(n: Column, least: float) -> Column:
    """Partition of sets by their size: sets as like as ``least`` stand in one class or in
    neighbouring ones, since the ratio of their sizes is ``least`` or more."""
    return F.floor(F.log(F.greatest(n, F.lit(1))) / F.log(F.lit(1.0 / least))).cast("int")


def likeness(a: Column, b: Column, least: float = LEAST) -> Column:
    """Jaccard similarity of two signature sets, 0 where it is under ``least``.

    Pruned: sets of length classes more than one apart, or whose sizes' ratio is under
    ``least``, cannot be that alike and are not compared; the rest is merged."""
    n, m = F.size(a), F.size(b)
    apart = F.abs(length_class(n, least) - length_class(m, least)) > 1
    far = F.least(n, m) < F.greatest(n, m) * least
    both = F.size(F.array_intersect(a, b))
    jaccard = both / (n + m - both)
    return F.when(apart | far, 0.0).otherwise(F.when(jaccard >= least, jaccard).otherwise(0.0))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, signatures, fingerprint of each row of ``docs`` (doc_id, text)."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return rows.select("doc_id", signature_set(F.col("text")).alias("signatures")).withColumn("fingerprint", as_string(F.col("signatures")))


def near_pairs(prints: DataFrame, threshold: float = 0.75) -> DataFrame:
    """Pairs (a < b, likeness) at or over ``threshold`` among classes of equal fingerprints;
    a and b are the least ids of their classes, ``class_pairs`` with ``classes`` restores all.

    Sets are partitioned by length: a set joins in its own length class and in the next
    ones that the ratio of lengths allows.  Within a class, sets share one of their rarest
    signatures (prefix of length n - ceil(threshold * n) + 1) or cannot be that alike."""
    sets = classes(prints).select("class_id", "signatures").distinct()
    each = sets.select("class_id", F.explode("signatures").alias("s"))
    order = each.groupBy("s").agg(F.count("*").alias("df"))
    n = F.size("signatures")
    ranked = each.join(order, "s").join(sets.select("class_id", n.alias("n")), "class_id")
    place = F.row_number().over(Window.partitionBy("class_id").orderBy("df", "s"))
    prefix = ranked.withColumn("at", place).where(F.col("at") <= F.col("n") - F.ceil(F.col("n") * threshold) + 1)
    prefix = prefix.withColumn("len_class", length_class(F.col("n"), threshold))
    left = prefix.select(F.col("class_id").alias("a"), F.col("n").alias("n_a"), "s", F.explode(F.array("len_class", F.col("len_class") + 1)).alias("len_class"))
    right = prefix.select(F.col("class_id").alias("b"), F.col("n").alias("n_b"), "s", "len_class")
    pairs = left.join(right, ["len_class", "s"]).where((F.col("a") != F.col("b")) & (F.col("n_b") * threshold <= F.col("n_a")) & (F.col("n_a") * threshold <= F.col("n_b")))
    pairs = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    named = lambda side: sets.select(F.col("class_id").alias(side), F.col("signatures").alias(f"s_{side}"))
    found = pairs.join(named("a"), "a").join(named("b"), "b").withColumn("likeness", likeness(F.col("s_a"), F.col("s_b"), threshold))
    return found.where(F.col("likeness") >= threshold).select("a", "b", "likeness")


def classes(prints: DataFrame) -> DataFrame:
    """Each row of ``prints`` with class_id, the least doc_id of its fingerprint."""
    least = prints.groupBy("fingerprint").agg(F.min("doc_id").alias("class_id"))
    return prints.join(least, "fingerprint")


def _bucketed(rows: DataFrame) -> DataFrame:
    """Adds bucket: ascending ranges of doc_id with about equal numbers of rows.

    Coarse cut points are percentiles (a bounded literal); each coarse range is divided
    evenly, so the number of buckets follows the partitions without longer literals."""
    parts = common.partitions(rows.sparkSession)
    bounds = common.range_bounds(rows, "doc_id", min(parts, COARSE))
    if not bounds:
        return rows.withColumn("bucket", F.lit(0).cast("long"))
    fine = max(1, parts // COARSE)
    cuts = F.array(*[F.lit(b) for b in bounds])
    coarse = F.size(F.filter(cuts, lambda b: b < F.col("doc_id")))
    low = F.get(cuts, coarse - 1).cast("double")
    high = F.get(cuts, coarse).cast("double")
    within = F.when(low.isNull() | high.isNull() | (fine == 1), 0).otherwise(F.least(F.lit(fine - 1), F.floor((F.col("doc_id") - low) * fine / (high - low))))
    return rows.withColumn("bucket", F.when(F.col("doc_id").isNull(), F.lit(0)).otherwise(coarse * fine + within).cast("long"))


def with_next(rows: DataFrame, columns: list[str], tie: str) -> DataFrame:
    """``rows`` with next_<column> of the row behind in descending doc_id; behind the last, the first.

    Each bucket is sorted by itself; the first row of a bucket is copied behind the end of
    the bucket above, so no task sees more than its bucket."""
    rows = _bucketed(rows)
    heads = rows.groupBy("bucket").agg(F.max("doc_id").alias("head"))
    ring = Window.orderBy("bucket")  # one row a bucket
    top = F.last("bucket").over(ring.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    heads = heads.withColumn("wrap", F.min("bucket").over(ring.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    heads = heads.withColumn("above", F.coalesce(F.lead("bucket").over(ring), F.when(F.col("bucket") == top, F.col("wrap"))))
    rows = rows.join(F.broadcast(heads.select("bucket", "head", "above")), "bucket")  # a row a bucket
    places = F.when(F.col("doc_id").eqNullSafe(F.col("head")), F.array(F.struct(F.col("bucket").alias("at"), F.lit(False).alias("copy")), F.struct(F.col("above").alias("at"), F.lit(True).alias("copy")))).otherwise(
        F.array(F.struct(F.col("bucket").alias("at"), F.lit(False).alias("copy")))
    )
    rows = rows.withColumn("place", F.explode(places)).withColumns({"at": F.col("place.at"), "copy": F.col("place.copy")}).drop("place", "bucket", "head", "above")
    w = Window.partitionBy("at").orderBy("copy", F.col("doc_id").desc_nulls_last(), tie)
    return rows.withColumns({f"next_{c}": F.lead(c).over(w) for c in columns}).where(~F.col("copy")).drop("at", "copy")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    rows = rows.withColumns({"signatures": signature_set(F.col("text")), "tie": F.xxhash64("text")})
    rows = with_next(rows, ["text", "signatures"], "tie")
    n = F.length("text")
    cut = F.floor(n / 3).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), n - cut), F.substring(F.col("next_text"), F.lit(1), cut))
    rows = rows.select("doc_id", n.cast("long").alias("n_chars"), "signatures", "next_signatures", edited.alias("edited"))
    # a lateral step keeps the edited signatures from being computed once for each use
    rows = rows.withColumn("edited_signatures", F.explode(F.array(signature_set(F.col("edited")))))
    size = F.size("signatures")
    return rows.select(
        "doc_id", "n_chars", size.alias("n_signatures"), length_class(size, LEAST).alias("length_class"), F.sha2("edited", 256).alias("edited_sha256"),
        as_string(F.col("signatures")).alias("fingerprint"), as_string(F.col("edited_signatures")).alias("edited_fingerprint"),
        likeness(F.col("signatures"), F.col("edited_signatures")).alias("near_edited"), likeness(F.col("signatures"), F.col("next_signatures")).alias("near_next"),
    )
