"""Line dedup by an exact set-similarity join.

Lines are sets of words.  A line goes if some earlier line (by document id, then position)
has a Jaccard similarity of `similarity` or more with it; whether that earlier line goes
too does not matter, so the result does not depend on any order of work.  Lines without a
word always stay.

Plan, all of it DataFrame expressions:

1. Every line is split once, into a stored array of word hashes.
2. Word counts over the whole table, by hash bucket, in one array of fixed size (a
   logarithm of the count for each bucket), give the order of rarity.
3. Each line gets the prefix of its word keys (rarity, then hash), and equal sets become
   one row with their first occurrence.
4. The prefixes are exploded.  A left semi join on the key, with length, position and
   bitmap conditions inside the join, leaves the sets that may have an earlier partner: a
   set leaves the join once per key at most, however many partners it has.
5. Each of those is compared with one likely partner, the first set with the same two
   neighbouring rare words.  Whole arrays move once a set.  This settles most.
6. The few others meet all earlier sets on the keys of their prefixes, with whole arrays.

A bitmap holds, for hash classes, the parity of the set's words in the class; two sets
differ in at least as many words as their bitmaps differ in bits.  Sets of more than
WIDE_FROM words have a bitmap of 128 classes (sig0 and sig1), others of 64 classes (sig0);
the halves of a wide one, folded together, are the bitmap of 64 classes.

A word stands for its 64-bit XXH64: "exact" means that no bound, sample or sketch decides,
only sets of hashes do (2**-64 for two given words to be taken for one).  Equal sets are
told by two 64-bit hashes of the sorted array of 56-bit keys.

Null text and null ids: null text has no lines and stays null; rows with a null id keep
their text as it is.  Documents with equal ids are taken in the order of their texts' hash;
rows equal in id and text are one document, and lose the same lines.  An empty table gives
an empty result.  Other columns are carried through, whatever their names; columns named
n_lines and n_removed are replaced by the ones made here.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ajx.llm.common import drop_stash, stash, table

BUCKETS_LOG2 = 19
MARKS_LOG2 = 22
WIDE_FROM = 70
SPACE = r"[\x20\x09-\x0D]+"


def _words(line: Column) -> Column:
    """Split a line at white space; one with no other white space than the space goes the short way."""
    return F.when(line.rlike(r"[\x09\x0B-\x0D]"), F.split(line, SPACE)).otherwise(F.split(line, " "))


def hashed_lines(docs: DataFrame) -> DataFrame:
    """From (id, copy, text): id, at and the array `hs` of different word hashes, for every line with a word.

    `at` is the line's number, plus copy * 2**32."""
    lines = docs.select("id", "copy", F.posexplode(F.split("text", "\n", -1)).alias("pos", "line")).filter(F.col("line").rlike(r"[^\x20\x09-\x0D]"))
    hashes = F.array_distinct(F.transform(_words(F.col("line")), lambda w: F.xxhash64(w)))
    at = F.shiftleft("copy", 32) + F.col("pos")
    return lines.select("id", at.alias("at"), F.array_remove(hashes, F.xxhash64(F.lit(""))).alias("hs"))  # splitting leaves empty words


def _one_array(values: DataFrame, slots: int) -> DataFrame:
    """From (b, v): one row, an array `slots` of as many longs, the values of each slot joined by or."""
    every = values.sparkSession.range(0, slots, 1, 1).select(F.col("id").alias("b"), F.lit(0).cast("long").alias("v"))
    filled = values.unionAll(every).groupBy("b").agg(F.bit_or("v").alias("v"))
    one = filled.agg(F.sort_array(F.collect_list(F.struct("b", "v"))).alias("xs"))
    return one.select(F.transform("xs", lambda x: x["v"]).alias("slots"))


def word_ranks(lines: DataFrame) -> DataFrame:
    """One row, an array with a rank for every hash bucket: 0 to 120 in the highest byte, growing with the count of lines that hold a word of the bucket."""
    counts = lines.select(F.explode("hs").alias("h")).groupBy(F.shiftrightunsigned("h", 64 - BUCKETS_LOG2).alias("b")).agg(F.count("*").alias("n"))
    rank = F.least(F.lit(120), F.floor(4 * F.log2(F.col("n") + 1))).cast("long")
    return _one_array(counts.select("b", F.shiftleft(rank, 56).alias("v")), 1 << BUCKETS_LOG2)


def _bit(h: Column) -> Column:
    """A long with the one bit that the lowest six bits of h name."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), h.bitwiseAND(F.lit(63).cast("long")).cast("int"))


def _parity(hashes: Column) -> Column:
    """Bit b: whether the set has an odd number of hashes of class b (the lowest six bits)."""
    return F.aggregate(hashes, F.lit(0).cast("long"), lambda acc, h: acc.bitwiseXOR(_bit(h)))


def _prefix(keys: Column, n: Column, percent: int) -> Column:
    """Two sets at or above the similarity share a key among the first of either: n - ceil(J n) + 1 keys."""
    first = F.slice(keys, 1, (n - F.ceil(n * percent / 100) + 1).cast("int"))
    return F.transform(first, lambda k: F.hash(k))  # 32 bits will do to bring sets together


def line_sets(lines: DataFrame, ranks: DataFrame, percent: int) -> DataFrame:
    """From (id, at, hs): id, at, two hashes of the set, its size n, bitmap (sig1: hashes from 0 on, for long sets only; sig0: the others) and prefix."""

    def key(h: Column) -> Column:  # never null, and said so: Spark sorts such an array as plain longs
        ranked = F.col("ranks")[F.shiftrightunsigned(h, 64 - BUCKETS_LOG2)].bitwiseOR(F.shiftrightunsigned(h, 8))
        return F.coalesce(ranked, F.lit(0).cast("long"))

    keyed = lines.select("id", "at", "hs", ranks.scalar().alias("ranks")).select(
        "id", "at", "hs", F.size("hs").alias("n"), F.sort_array(F.transform("hs", key)).alias("keys")
    )
    n = F.col("n")
    half = F.when(n > WIDE_FROM, _parity(F.filter("hs", lambda h: h >= 0))).otherwise(F.lit(0).cast("long"))
    marked = keyed.select("id", "at", "n", "keys", _parity(F.col("hs")).alias("sig"), half.alias("sig1"))
    return marked.select(
        "id", "at", F.xxhash64("keys").alias("k1"), F.xxhash64("keys", F.lit(1)).alias("k2"), "n",
        F.col("sig").bitwiseXOR(F.col("sig1")).alias("sig0"), "sig1", _prefix(F.col("keys"), n, percent).alias("prefix"),
    )


def _earlier(x: str = "x", y: str = "y") -> Column:
    return (F.col(f"{y}.id") < F.col(f"{x}.id")) | ((F.col(f"{y}.id") == F.col(f"{x}.id")) & (F.col(f"{y}.at") < F.col(f"{x}.at")))


def _distance(x: str = "x", y: str = "y") -> Column:
    """Bits in which the bitmaps of both sets differ, wide ones folded unless both are wide."""
    apart = [F.col(f"{x}.{s}").bitwiseXOR(F.col(f"{y}.{s}")) for s in ("sig0", "sig1")]
    both = (F.col(f"{x}.n") > WIDE_FROM) & (F.col(f"{y}.n") > WIDE_FROM)
    return F.when(both, F.bit_count(apart[0]) + F.bit_count(apart[1])).otherwise(F.bit_count(apart[0].bitwiseXOR(apart[1])))


def _close(p: int, x: str = "x", y: str = "y") -> Column:
    """No bound on lengths or differing words rules the pair out.  With o common words of n and m, J >= p/100 is (100 + p) o >= p (n + m)."""
    n, m = F.col(f"{x}.n"), F.col(f"{y}.n")
    room = (100 - p) * (n + m)
    return (100 * m >= p * n) & (100 * n >= p * m) & ((100 + p) * _distance(x, y) <= room)


def _fits(p: int) -> Column:
    """Same key, x later than y, and no bound rules the pair out."""
    left = F.least(F.col("x.n") - F.col("x.i"), F.col("y.n") - F.col("y.i"))
    return (F.col("x.key") == F.col("y.key")) & _earlier() & ((100 + p) * left >= p * (F.col("x.n") + F.col("y.n"))) & _close(p)


def _exploded(sets: DataFrame, *more: str) -> DataFrame:
    return sets.select("id", "at", "n", "sig0", "sig1", *more, F.posexplode("prefix").alias("i", "key"))


def _alike(percent: int) -> Column:
    """Jaccard similarity of the whole sets of x and y."""
    common = F.size(F.array_intersect("x.hs", "y.hs"))
    return (100 + percent) * common >= percent * (F.size("x.hs") + F.size("y.hs"))


def _slot(*columns: str) -> Column:
    return F.shiftrightunsigned(F.xxhash64(*columns), 64 - MARKS_LOG2)


def _marks(df: DataFrame, *columns: str) -> DataFrame:
    """One row, a bitmap of 2**MARKS_LOG2 slots as an array: a first sieve ahead of a join, of fixed size; the join alone decides."""
    slots = df.select(_slot(*columns).alias("s"))
    bits = slots.select(F.shiftright("s", 6).alias("b"), _bit(F.col("s")).alias("v"))
    return stash(_one_array(bits, (1 << MARKS_LOG2) // 64))


def _marked(marks: DataFrame, *columns: str) -> Column:
    slot = _slot(*columns)
    return F.call_function("getbit", F.get(marks.scalar(), F.shiftright(slot, 6).cast("int")), slot.bitwiseAND(F.lit(63)).cast("int")) == 1


def nominees(sets: DataFrame, later: DataFrame, percent: int) -> DataFrame:
    """(id, at, yid, yat): for sets of `later`, the nearest of at most four earlier sets, each the first one with the same two neighbouring rare words.

    One row a set at most: a large group of near copies costs as many rows as it has sets."""
    pair = F.zip_with(F.slice("prefix", 1, 4), F.slice("prefix", 2, 4), lambda a, b: F.xxhash64(a, b))
    rows = _marks(later, "id", "at")
    of_later = sets.filter(_marked(rows, "id", "at")).join(later, ["id", "at"], "left_semi")
    groups = stash(of_later.select("id", "at", "n", "sig0", "sig1", F.explode(pair).alias("g")))
    marks = _marks(groups, "g")
    every = sets.select("id", "at", "n", "sig0", "sig1", F.explode(pair).alias("g")).filter(_marked(marks, "g"))
    heads = every.groupBy("g").agg(F.min(F.struct("id", "at", "n", "sig0", "sig1")).alias("y")).select("g", "y.*")
    near = groups.alias("x").join(heads.alias("y"), F.col("x.g") == F.col("y.g")).filter(_earlier() & _close(percent))
    best = near.groupBy("x.id", "x.at").agg(F.min(F.struct(_distance().alias("apart"), F.col("y.id").alias("yid"), F.col("y.at").alias("yat"))).alias("best"))
    named = stash(best.select("id", "at", "best.yid", "best.yat"))
    drop_stash(rows, groups, marks)
    return named


def similar_to_earlier(sets: DataFrame, lines: DataFrame, percent: int) -> DataFrame:
    """(id, at) of the distinct sets with an earlier one at or above the similarity.

    sets: id, at, n, bitmaps, prefix.  lines: id, at, hs, for these and other lines."""
    keys = _exploded(sets)
    later = stash(keys.alias("x").join(keys.alias("y").hint("merge"), _fits(percent), "left_semi").select("id", "at").distinct())

    # Most have a likely partner, and one comparison settles them.
    named = nominees(sets, later, percent)
    partners = named.select(F.col("yid").alias("id"), F.col("yat").alias("at"), F.lit(None).cast("long").alias("yid"), F.lit(None).cast("long").alias("yat"))
    wanted = stash(named.unionAll(partners).groupBy("id", "at").agg(F.max("yid").alias("yid"), F.max("yat").alias("yat")))
    there = _marks(wanted, "id", "at")
    whole = stash(lines.filter(_marked(there, "id", "at")).join(wanted, ["id", "at"]))
    xs, ys = whole.filter("yid is not null").alias("x"), whole.select("id", "at", "hs").alias("y")
    settled = stash(xs.join(ys, (F.col("x.yid") == F.col("y.id")) & (F.col("x.yat") == F.col("y.at"))).filter(_alike(percent)).select("x.id", "x.at"))
    rest = stash(later.join(settled, ["id", "at"], "left_anti"))
    drop_stash(later, named, wanted, there, whole)
    if rest.isEmpty():
        return settled

    # The others meet every earlier set with which they share a key of the prefix.
    rows = _marks(rest, "id", "at")
    open_sets = stash(sets.filter(_marked(rows, "id", "at")).join(rest, ["id", "at"], "left_semi"))
    open_keys = _exploded(open_sets)
    marks = _marks(open_keys, "key")
    near = stash(_exploded(sets).filter(_marked(marks, "key")))
    # Whole arrays go with a set only to those of its keys at which some partner passes the bounds.
    early = stash(near.alias("y").join(open_keys.alias("x"), _fits(percent), "left_semi"))
    late = stash(open_keys.alias("x").join(early.alias("y"), _fits(percent), "left_semi"))
    wanted = stash(early.select("id", "at").unionAll(late.select("id", "at")).distinct())
    there = _marks(wanted, "id", "at")
    whole = stash(lines.filter(_marked(there, "id", "at")).join(wanted, ["id", "at"]))
    xs, ys = late.join(whole, ["id", "at"]).alias("x"), early.join(whole, ["id", "at"]).alias("y")
    found = xs.join(ys.hint("merge"), _fits(percent) & _alike(percent), "left_semi").select("id", "at").distinct()
    beaten = stash(settled.unionAll(found))
    drop_stash(settled, rest, rows, open_sets, marks, near, early, late, wanted, there, whole)
    return beaten


def _numbered(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """docs with __copy: 0, or for ids of several texts the text's place in the order of its hash."""
    several = docs.filter(F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("__id")).agg(F.count("*").alias("__n")).filter("__n > 1").select("__id")
    if several.isEmpty():
        return docs.withColumn("__copy", F.lit(0).cast("long"))
    digest = F.xxhash64(F.col(text_col))
    texts = docs.select(F.col(id_col).alias("__id"), digest.alias("__hash")).join(several, "__id", "left_semi").distinct()
    places = texts.withColumn("__copy", F.row_number().over(Window.partitionBy("__id").orderBy("__hash")).cast("long") - 1)
    out = docs.withColumn("__hash0", digest).join(places, (F.col(id_col) == F.col("__id")) & (F.col("__hash0") == F.col("__hash")), "left")
    return out.withColumn("__copy", F.coalesce("__copy", F.lit(0).cast("long"))).drop("__id", "__hash", "__hash0")


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = 0.8) -> DataFrame:
    """(id_col, copy, removed): for every document that loses lines, the sorted zero-based numbers of those lines.

    copy is 0 but for ids of several texts, which it numbers in the order of the texts' hash."""
    percent = round(100 * similarity)
    slim = _numbered(docs.select(id_col, text_col), id_col, text_col).select(F.col(id_col).alias("id"), F.col("__copy").alias("copy"), F.col(text_col).alias("text"))
    # Numbers into a dictionary of hashes: nothing is left to compress.
    lines = stash(hashed_lines(slim.filter("id is not null and text is not null")), **{"parquet.dictionary.page.size": str(8 << 20), "compression": "none"})
    ranks = stash(word_ranks(lines))
    found = line_sets(lines, ranks, percent)
    firsts = [F.first(c).alias(c) for c in ("n", "sig0", "sig1", "prefix")]
    sets = stash(found.groupBy("k1", "k2").agg(F.min(F.struct("id", "at")).alias("first"), *firsts).select("first.*", "n", "sig0", "sig1", "prefix"))
    drop_stash(ranks)
    beaten = similar_to_earlier(sets, lines, percent)
    repeats = lines.select("id", "at").join(sets.select("id", "at"), ["id", "at"], "left_anti")
    gone = repeats.unionAll(beaten).select(F.col("id").alias(id_col), F.shiftright("at", 32).alias("copy"), F.col("at").bitwiseAND(F.lit((1 << 32) - 1)).cast("int").alias("at"))
    out = stash(gone.groupBy(id_col, "copy").agg(F.sort_array(F.collect_set("at")).alias("removed")))
    drop_stash(lines, sets, beaten)
    return out


def without_lines(docs: DataFrame, gone: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with the numbered lines taken out, and the columns n_lines and n_removed."""
    removed = gone.select(F.col(id_col).alias("__id"), F.col("copy").alias("__of"), F.col("removed").alias("__removed"))
    numbered = _numbered(docs, id_col, text_col)
    out = numbered.join(removed.hint("shuffle_hash"), (F.col(id_col) == F.col("__id")) & (F.col("__copy") == F.col("__of")), "left")
    parts = F.split(F.col(text_col), "\n", -1)
    kept = F.filter(parts, lambda line, i: ~F.array_contains(F.col("__removed"), i))
    text = F.when(F.col("__removed").isNull(), F.col(text_col)).otherwise(F.array_join(kept, "\n"))
    n = F.when(F.col(text_col).isNull(), 0).otherwise(F.size(parts)).cast("long")
    counted = F.coalesce(F.size("__removed"), F.lit(0)).cast("long")
    counted = F.when(F.col("__removed").isNull(), 0).otherwise(counted)
    return out.withColumns({"__text": text, "n_lines": n, "n_removed": counted}).withColumn(text_col, F.col("__text")).drop("__text", "__id", "__of", "__copy", "__removed")


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_lines, n_removed, kept_chars and the kept text's sha256."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    kept = without_lines(docs, dedup_lines(docs))
    return kept.select(
        "doc_id", "n_lines", "n_removed", F.length("text").cast("long").alias("kept_chars"), F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256")
    )


#: First lines by set, then every line with an earlier set of Jaccard 0.8 or more, by plain comparison through shared words.
OP3_SQL = r"""
WITH lines AS (
  SELECT doc_id, text, unnest(range(len(string_split(text, chr(10))))) AS pos, unnest(string_split(text, chr(10))) AS line FROM documents),
sets AS (
  SELECT doc_id, pos, list_sort(list_distinct(regexp_extract_all(line, '[^\x20\x09-\x0D]+'))) AS ws FROM lines
  WHERE regexp_matches(line, '[^\x20\x09-\x0D]')),
firsts AS (
  SELECT ws, min(struct_pack(d := doc_id, a := pos)) AS f FROM sets GROUP BY ws),
words AS (
  SELECT f, len(ws) AS n, unnest(ws) AS w FROM firsts),
freq AS (SELECT w, count(*) AS c FROM words GROUP BY w),
ranked AS (
  SELECT f, n, w, row_number() OVER (PARTITION BY f ORDER BY c, w) AS i FROM words JOIN freq USING (w)),
prefix AS (SELECT * FROM ranked WHERE i <= n - CAST(ceil(n * 80 / 100.0) AS BIGINT) + 1),
pairs AS (
  SELECT DISTINCT x.f AS late, y.f AS early FROM prefix x JOIN prefix y ON x.w = y.w AND y.f < x.f AND 5 * y.n >= 4 * x.n AND 5 * x.n >= 4 * y.n),
near AS (
  SELECT DISTINCT late FROM pairs JOIN firsts a ON a.f = late JOIN firsts b ON b.f = early
  WHERE 9 * len(list_intersect(a.ws, b.ws)) >= 4 * (len(a.ws) + len(b.ws))),
gone AS (
  SELECT s.doc_id, s.pos FROM sets s JOIN firsts USING (ws) LEFT JOIN near ON near.late = f
  WHERE near.late IS NOT NULL OR f <> struct_pack(d := s.doc_id, a := s.pos)),
kept AS (
  SELECT l.doc_id, count(*) AS n_lines, count(g.pos) AS n_removed,
         coalesce(string_agg(l.line, chr(10) ORDER BY l.pos) FILTER (WHERE g.pos IS NULL), '') AS text
  FROM lines l LEFT JOIN gone g ON l.doc_id = g.doc_id AND l.pos = g.pos GROUP BY l.doc_id)
SELECT d.doc_id, coalesce(n_lines, 0) AS n_lines, coalesce(n_removed, 0) AS n_removed,
       CAST(length(CASE WHEN d.text IS NULL THEN NULL ELSE kept.text END) AS BIGINT) AS kept_chars, sha256(CASE WHEN d.text IS NULL THEN NULL ELSE kept.text END) AS text_sha256
FROM documents d LEFT JOIN kept USING (doc_id)
"""
