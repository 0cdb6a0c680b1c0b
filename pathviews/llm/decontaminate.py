"""Benchmark decontamination by spaced-seed hashing.

Texts become lower-case words of letters and digits. Every place of a document is hashed under three
fixed masks of six words that skip some places between; equal hashes of a benchmark item are hits. A
hit fixes how the item lies against the document (its diagonal); on each diagonal the item's words are
compared with the document's, and the document is contaminated if some window of ``WINDOW`` words, or
of the whole item where it is shorter, agrees in at least ``SHARE`` of its places. A window may reach
beyond the document's ends; the places there do not agree. So the shortest verbatim run that is surely found
is 16 words of an item of 20 or more, in mid-document, at an end or as the whole document, and
ceil(0.8 n) words of an item of n words; shorter runs of an item are no leak by this rule. The masks together
hit every window of 20 that agrees so far, wherever its differing words are, and items of 17 to 19 words;
shorter items have a further mask of three words in a row: the words that agree lie in so few runs
between the allowed differing words that one run has three words or more.

Hits are found by streaming documents past the hashed benchmark, which is broadcast only below a
checked size; beyond it the join is shuffled. Only hits, never texts, are exchanged.

Edge cases: null and empty texts have no words and are clean; items with fewer than ``LEAST_WORDS``
words are too short to prove a leak and are passed over; items without id count, but are not listed;
repeated rows and items with equal texts are judged alike; empty tables give clean or no documents;
other columns are kept by ``clean``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shielded, table

WINDOW, SHARE, LEAST_WORDS = 20, 0.8, 8
#: Fixed masks: which places of a window a hash reads. Any 20 places with 4 wrong hold one of them.
MASKS = ((0, 1, 2, 3, 5, 6), (0, 1, 2, 4, 8, 9), (0, 1, 2, 4, 5, 6))
#: A further mask, for items of fewer words than ``SHORT``; left out where there is no such item.
SHORT, SHORT_MASK = 17, (0, 1, 2)
#: Hashes of the benchmark that are broadcast, at most; some 40 bytes each.
MOST_BROADCAST = 1_000_000


def tokens(text: Column) -> Column:
    bare = F.btrim(F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", " "))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, " "))


def _row_key() -> list[Column]:
    text = F.coalesce("text", F.lit(""))
    return [F.xxhash64("doc_id", text).alias("__r1"), F.xxhash64(F.lit(1), "doc_id", text).alias("__r2")]


def _seeds(frame: DataFrame, words: str, masks: tuple[tuple[int, ...], ...]) -> DataFrame:
    """Add __at, __mask and __seed: a row per place and mask."""
    # The shortest mask decides how near the end a place may be; longer ones read nulls there.
    last = F.size(words) - 1 - min(m[-1] for m in masks)
    places = F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))
    placed = frame.withColumn("__at", F.explode(places))
    word = lambda k: F.get(F.col(words), F.col("__at") + k)
    made = [F.xxhash64(F.lit(i), *[word(k) for k in mask]) for i, mask in enumerate(masks)]
    return placed.select("*", F.posexplode(F.array(*made)).alias("__mask", "__seed"))


def benchmark_words(benchmark: DataFrame) -> DataFrame:
    items = benchmark.select("item_id", tokens(F.col("text")).alias("__item")).where(F.size("__item") >= LEAST_WORDS)
    return items.withColumn("__key", F.xxhash64("__item")).dropDuplicates(["item_id", "__key"])


def leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Contaminated rows: their 128-bit key, the ids of leaked items and the number of places found."""
    items = benchmark_words(benchmark)
    total, least = items.select(F.coalesce(F.sum(F.size("__item")), F.lit(0)), F.min(F.size("__item"))).first()
    masks = MASKS if least is None or least >= SHORT else (*MASKS, SHORT_MASK)
    sown = _seeds(items, "__item", masks).where((F.col("__mask") < len(MASKS)) | (F.size("__item") < SHORT))
    seeds = sown.select("__seed", "__key", F.col("__at").alias("__p"), F.size("__item").alias("__n")).distinct()
    fits = total * len(masks) <= MOST_BROADCAST
    side = (lambda x: F.broadcast(x)) if fits else (lambda x: x)
    words = docs.select(*_row_key(), tokens(F.col("text")).alias("__words"))
    shift = (F.col("__at") - F.col("__p")).alias("__shift")
    if fits:
        hits = _seeds(words, "__words", masks).join(side(seeds), "__seed").select("*", shift)
    else:  # only keys and places are exchanged with the seeds; texts that are hit are joined to these once
        keyed = _seeds(words, "__words", masks).select("__r1", "__r2", "__at", "__seed")
        places = keyed.join(seeds, "__seed").select("__r1", "__r2", "__key", "__n", shift).distinct()
        hits = places.join(words.dropDuplicates(["__r1", "__r2"]), ["__r1", "__r2"])
    shift = F.col("__shift")
    found = hits.select(
        "__r1", "__r2", "__key", "__shift",
        F.slice("__words", F.greatest(shift, F.lit(0)) + 1, F.col("__n") + F.least(shift, F.lit(0))).alias("__part"),
    ).dropDuplicates(["__r1", "__r2", "__key", "__shift"])
    texts = items.select("__key", "item_id", "__item")
    laid = found.join(side(texts), "__key")
    against = F.slice("__item", F.greatest(-F.col("__shift"), F.lit(0)) + 1, F.size("__part"))
    same = laid.withColumn("__same", F.zip_with("__part", against, lambda a, b: (a == b).cast("int")))
    window = F.least(F.lit(WINDOW), F.size("__item"))
    # Where the document begins or ends inside the item, fewer places than a window are left to agree.
    same = same.withColumn("__window", window).where(F.size("__same") >= F.ceil(F.lit(SHARE) * F.col("__window")))
    starts = F.sequence(F.lit(1), F.greatest(F.size("__same") - F.col("__window") + 1, F.lit(1)))
    counts = F.transform(starts, lambda s: F.aggregate(F.slice("__same", s, F.col("__window")), F.lit(0), lambda acc, x: acc + x))
    sure = same.where(F.array_max(counts) >= F.ceil(F.lit(SHARE) * F.col("__window")))
    return sure.groupBy("__r1", "__r2").agg(F.sort_array(F.collect_set("item_id")).alias("items"), F.count("*").alias("n_places"))


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents that hold no benchmark passage."""
    found = leaks(docs, benchmark).select("__r1", "__r2")
    kept = lambda frame: frame.select("*", *_row_key()).join(found.hint("shuffle_hash"), ["__r1", "__r2"], "left_anti").select(frame.columns)
    return shielded(docs, kept)


def op7_spaced_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether each document is contaminated, and by which items."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = leaks(docs, table(spark, sf_dir, "benchmark"))
    judged = docs.select("doc_id", *_row_key()).join(found.hint("shuffle_hash"), ["__r1", "__r2"], "left")
    return judged.select(
        "doc_id",
        F.col("items").isNotNull().alias("contaminated"),
        F.coalesce(F.array_join("items", ","), F.lit("")).alias("item_ids"),
    )


_WORDS_SQL = r"string_split(trim(regexp_replace(lower(coalesce(text, '')), '[^\p{L}\p{N}]+', ' ', 'g')), ' ')"
OP7_SQL = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_WORDS_SQL} AS w FROM documents),
b AS (SELECT item_id, {_WORDS_SQL} AS w FROM benchmark),
items AS (SELECT item_id, w, len(w) AS n, least({WINDOW}, len(w)) AS width FROM b WHERE len(w) >= {LEAST_WORDS}),
dw AS (SELECT r, len(w) AS dn, unnest(w) AS word, generate_subscripts(w, 1) AS i FROM d),
iw AS (SELECT item_id, n, width, unnest(w) AS word, generate_subscripts(w, 1) AS j FROM items),
diagonals AS (
  SELECT r, item_id, i - j AS shift, any_value(dn) AS dn, any_value(n) AS n, any_value(width) AS width, list(j) AS places
  FROM dw JOIN iw USING (word) GROUP BY r, item_id, i - j HAVING count(*) >= ceil({SHARE} * any_value(width))
),
windows AS (
  SELECT r, item_id, width, places, unnest(range(greatest(1, 1 - shift), least(n, dn - shift) - width + 2)) AS s FROM diagonals
),
leaked AS (
  SELECT r, list_sort(list(DISTINCT item_id)) AS items FROM windows
  WHERE len(list_filter(places, lambda x: x >= s AND x < s + width)) >= ceil({SHARE} * width) GROUP BY r
)
SELECT doc_id, items IS NOT NULL AS contaminated, coalesce(array_to_string(items, ','), '') AS item_ids
FROM d LEFT JOIN leaked USING (r)
"""
