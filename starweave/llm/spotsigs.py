"""Document fingerprints from spot signatures, in DataFrame functions only.

A spot is a content word right after a common word; its signature is a hash of the chain of content words
that starts there. Common words carry running prose but not boilerplate, so the set of signatures follows
what a text says. A text with under ``FEW`` spots adds all pairs of adjacent words, or itself if it has no
words. Fingerprints are compared by Jaccard likeness; ``near_duplicates`` finds all pairs above a
threshold by set-length partitions and rare-signature prefixes.

Null texts count as empty. Equal texts have equal fingerprints. In the order by id a null id comes last, equal
ids follow a hash of the text, and repeated rows count once and get equal results. A lone document is its
own successor; an empty table gives no rows. Texts are read whole; further columns aren't read.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from starweave.llm.text import id_and_text, ranked
from starweave.plans.scratch import materialize

# Common words of the four languages that serve as anchors.
ANCHORS = ("a an and are as at be by for from in is it of on or that the this to was with "
           "das der die ein eine im in ist mit nicht sich und von zu "
           "dans de des du elle en est et il la le les ou par pour que qui un une "
           "al con del el es esta la las los no para por se su una y").split()
CHAIN, FEW, WORD = 2, 4, r"[\p{L}\p{N}]+"


def with_signatures(df: DataFrame, text: str, out: str) -> DataFrame:
    """Add the sorted set of signatures (8 hexadecimal digits each) of a text column."""
    anchor = "^"
    words = F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))
    df = df.withColumn("_words", words)
    marked = F.array_join(F.transform("_words", lambda w: F.when(w.isin(ANCHORS), anchor).otherwise(w)), " ")
    df = df.withColumn("_chain", F.split(F.rtrim(F.regexp_replace(marked, r"(?:\^ )+", anchor)), " "))
    link = lambda i: F.coalesce(F.ltrim(F.get("_chain", i), F.lit(anchor)), F.lit(""))
    spots = F.transform("_chain", lambda x, i: F.when(x.startswith(anchor) & (F.ltrim(x, F.lit(anchor)) != ""), F.concat_ws(" ", *[link(i + j) for j in range(CHAIN)])))
    df = df.withColumn("_spots", F.array_distinct(F.filter(spots, lambda x: x.isNotNull())))
    pairs = F.transform("_words", lambda w, i: F.concat_ws(" ", w, F.coalesce(F.get("_words", i + 1), F.lit(""))))
    rest = F.when(F.size("_words") == 0, F.array(F.col(text))).otherwise(pairs)
    df = df.withColumn("_spots", F.when(F.size("_spots") < FEW, F.concat("_spots", rest)).otherwise(F.col("_spots")))
    hashed = F.array_sort(F.array_distinct(F.transform("_spots", lambda x: F.substring(F.md5(x), 1, 8))))
    return df.withColumn(out, hashed).drop("_words", "_chain", "_spots")


def likeness(a: Column, b: Column) -> Column:
    both = F.size(F.array_intersect(a, b))
    return both / (F.size(a) + F.size(b) - both)


def fingerprint_and_edit(docs: DataFrame) -> DataFrame:
    """One row per document: its fingerprint, that of its edited text, and likenesses to it and to the next document.

    The edit replaces the last third by the start of the next document in descending order of ids. The order is
    found on a narrow table; texts are shuffled once by row hash (both sides of the join read that one exchange, so
    they must ask it for the same columns), and only the starts that are asked for travel again.
    """
    rows = id_and_text(docs).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.withColumn("k", F.xxhash64("doc_id", "text"))
    narrow = rows.groupBy("k").agg(F.max("doc_id").alias("doc_id"), F.max(F.char_length("text")).alias("n"))
    order = materialize(ranked(narrow, [], [F.col("doc_id").desc_nulls_last(), F.col("k")]), "order")
    total = order.agg(F.count("*").alias("total"))
    asked = order.select(F.col("k").alias("asker"), F.floor(F.col("n") / 3).alias("take"), "rank").crossJoin(F.broadcast(total))
    asked = asked.withColumn("rank", (F.col("rank") + 1) % F.col("total"))
    asked = order.select("k", "rank").join(asked.drop("total"), "rank").select("k", "asker", "take")
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = rows.repartition(parts, "k")
    given = with_signatures(dealt.dropDuplicates(["k"]).join(asked, "k"), "text", "next_sigs")
    packed = F.unhex(F.array_join("next_sigs", ""))  # four bytes a signature on the way
    given = given.select(F.col("asker").alias("k"), F.expr("left(text, take)").alias("start"), packed.alias("packed"), F.col("doc_id").alias("next_doc_id"))
    full = dealt.join(given, "k").withColumn("next_sigs", F.regexp_extract_all(F.lower(F.hex("packed")), F.lit(".{8}"), F.lit(0))).withColumn("n_chars", F.char_length("text").cast("long"))
    full = full.withColumn("edited", F.concat(F.expr("left(text, cast(n_chars - floor(n_chars / 3) as int))"), F.col("start")))
    full = with_signatures(with_signatures(full, "text", "sigs"), "edited", "edited_sigs")
    return full.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), F.array_join("sigs", "").alias("fingerprint"), F.array_join("edited_sigs", "").alias("edited_fingerprint"),
                       likeness(F.col("sigs"), F.col("edited_sigs")).alias("near_edited"), likeness(F.col("sigs"), F.col("next_sigs")).alias("near_next"), "next_doc_id")


def near_duplicates(docs: DataFrame, least: float = 0.8) -> tuple[DataFrame, DataFrame]:
    """All pairs of different fingerprints with a likeness of ``least`` or more, and each document's class.

    Returns pairs (a, b, likeness) of class ids and members (doc_id, class_id): documents of equal signature sets
    are one class, named by its smallest id. Sets whose lengths differ by more than the threshold allows never
    meet: a set is looked up in the length partitions of its own and the next size step only. Of sets that can
    meet, those in reach share one of their rarest n - ceil(least * n) + 1 signatures, so only these are joined.
    """
    sets = with_signatures(id_and_text(docs).withColumn("text", F.coalesce("text", F.lit(""))), "text", "sigs").select("doc_id", "sigs")
    sets = materialize(sets.withColumn("fp", F.md5(F.array_join("sigs", ""))), "signatures")
    classes = sets.groupBy("fp").agg(F.min("doc_id").alias("class_id"), F.first("sigs").alias("sigs"))
    classes = materialize(classes.withColumn("n", F.size("sigs")), "classes")
    members = sets.select("doc_id", "fp").join(classes.select("fp", "class_id"), "fp").select("doc_id", "class_id")
    each = classes.select("class_id", "n", F.explode("sigs").alias("sig"))
    often = each.groupBy("sig").agg(F.count("*").alias("often"))
    rare = each.join(often, "sig").groupBy("class_id").agg(F.array_sort(F.collect_list(F.struct("often", "sig"))).alias("by_rarity"))
    reach = (F.col("n") - F.ceil(F.lit(least) * F.col("n") - 1e-9) + 1).cast("int")
    step = F.floor(F.log(F.col("n").cast("double")) / F.lit(-math.log(least)) + 1e-9).cast("long")
    prefix = classes.join(rare, "class_id").withColumn("step", step).select("class_id", "n", "step", F.explode(F.slice("by_rarity", F.lit(1), reach)).alias("r"))
    prefix = prefix.select("class_id", "n", "step", F.col("r.sig").alias("sig"))
    a = prefix.select(F.col("class_id").alias("a"), F.col("n").alias("n_a"), "sig", F.explode(F.array("step", F.col("step") + 1)).alias("step"))
    b = prefix.select(F.col("class_id").alias("b"), F.col("n").alias("n_b"), "sig", "step")
    ordered = (F.col("n_a") < F.col("n_b")) | ((F.col("n_a") == F.col("n_b")) & (F.col("a") < F.col("b")))
    found = a.join(b, ["sig", "step"]).filter(ordered & (F.col("n_a") >= F.col("n_b") * least - 1e-9)).select("a", "b").distinct()
    found = found.join(classes.select(F.col("class_id").alias("a"), F.col("sigs").alias("sa")), "a").join(classes.select(F.col("class_id").alias("b"), F.col("sigs").alias("sb")), "b")
    scored = found.withColumn("likeness", likeness(F.col("sa"), F.col("sb"))).filter(F.col("likeness") >= least)
    return scored.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "likeness"), members


_SIGS = r"""
  list_sort(list_distinct([substr(md5(x), 1, 8) FOR x IN (
    CASE WHEN len(spots) < 4 THEN list_concat(spots, CASE WHEN len(words) = 0 THEN [{text}] ELSE
      [trim(words[i] || ' ' || coalesce(words[i + 1], '')) || CASE WHEN words[i + 1] IS NULL THEN ' ' ELSE '' END FOR i IN range(1, len(words) + 1)] END)
    ELSE spots END)]))"""


def oracle() -> str:
    anchors = ", ".join(f"'{w}'" for w in sorted(set(ANCHORS)))

    def sets(source: str, text: str, out: str) -> str:
        chain = f"string_split(rtrim(regexp_replace(list_aggregate([CASE WHEN w IN ({anchors}) THEN '^' ELSE w END FOR w IN words], 'string_agg', ' '), '(?:\\^ )+', '^', 'g')), ' ')"
        return (f"SELECT *, {_SIGS.format(text=text)} AS {out} FROM (SELECT *, list_distinct([ltrim(chain[i], '^') || ' ' || coalesce(ltrim(chain[i + 1], '^'), '') "
                f"FOR i IN range(1, len(chain) + 1) IF starts_with(chain[i], '^') AND ltrim(chain[i], '^') <> '']) AS spots FROM "
                f"(SELECT *, coalesce({chain}, []) AS chain FROM (SELECT *, regexp_extract_all(lower({text}), '[\\p{{L}}\\p{{N}}]+') AS words FROM {source})))")

    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
n AS (SELECT *, length(text) AS n_chars, coalesce(lead(text) OVER w, first_value(text) OVER (ORDER BY doc_id DESC)) AS next, coalesce(lead(doc_id) OVER w, max(doc_id) OVER ()) AS next_doc_id FROM d WINDOW w AS (ORDER BY doc_id DESC)),
e AS (SELECT doc_id, next_doc_id, text, next, n_chars, left(text, n_chars - n_chars // 3) || left(next, n_chars // 3) AS edited FROM n),
s1 AS (SELECT doc_id, next_doc_id, text, next, n_chars, edited, sigs FROM ({sets('e', 'text', 'sigs')})),
s2 AS (SELECT doc_id, next_doc_id, next, n_chars, edited, sigs, edited_sigs FROM ({sets('s1', 'edited', 'edited_sigs')})),
s3 AS (SELECT doc_id, next_doc_id, n_chars, edited, sigs, edited_sigs, next_sigs FROM ({sets('s2', 'next', 'next_sigs')})),
j AS (SELECT *, len(list_intersect(sigs, edited_sigs)) AS x, len(list_intersect(sigs, next_sigs)) AS y FROM s3)
SELECT doc_id, n_chars::BIGINT AS n_chars, sha256(edited) AS edited_sha256, array_to_string(sigs, '') AS fingerprint, array_to_string(edited_sigs, '') AS edited_fingerprint,
       x::DOUBLE / (len(sigs) + len(edited_sigs) - x) AS near_edited, y::DOUBLE / (len(sigs) + len(next_sigs) - y) AS near_next, next_doc_id
FROM j"""
