"""Quality rules: hashed n-gram log-likelihood ratio of a trusted multinomial against the raw corpus (native).

Words and word pairs are hashed into a fixed number of buckets. The trusted counts come from documents labelled good whose
id's crc32 is even, the raw counts from every document. A document's score is the mean weight of its n-grams; weights are whole
thousandths of a nat, so that sums are exact and the verdict is the same on every run and machine. Base rules come first.

The threshold is set in each run from the labelled documents that the model was not fitted on (odd crc32) and that pass the base
rules: of the cuts that keep 99 of 100 good ones, the one that parts good from bad best (share of good ones kept less share of bad
ones kept; of equal cuts the lowest), moved halfway down to the next bad score below it.

Defined cases: null or empty text has no words and fails the base rules; without labelled good documents every weight is
0; without good or without bad labelled documents to set the threshold by, or without a bad one below the cut, the base rules alone
decide; an empty table gives an empty table; repeated rows are judged one by one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathtable.llm.common import crc_mod, fresh, pieces, table, words

#: Buckets of words, and as many of word pairs. The weights travel as one literal of 2 * BUCKETS numbers.
BUCKETS = 4096
#: Base rules (fixed by the contract).
LEAST_WORDS, REPEAT_PERCENT = 50, 50
#: Bits of the map of labelled ids that spares most texts the way to the join; a bound on its size. Beside as many ids it only
#: spares fewer of them.
BITS = 1 << 20
#: Percent of the good documents that the threshold keeps at least.
KEEP_PERCENT = 99


def hashes(w: Column) -> Column:
    return F.transform(w, lambda x: F.crc32(x.cast("binary")))


def pairs(h: Column, two) -> Column:
    """two(a, b) for each word's hash a and the next one's b, which is null behind the last word."""
    both = F.arrays_zip(h.alias("a"), F.slice(h, 2, F.greatest(F.size(h), F.lit(1))).alias("b"))
    return F.transform(both, lambda x: two(x["a"], x["b"]))


def one_bucket(a: Column) -> Column:
    return (a % BUCKETS).cast("int")


def pair_bucket(a: Column, b: Column) -> Column:
    return ((a * 31 + b) % BUCKETS + BUCKETS).cast("int")


def base_columns(docs: DataFrame, keep: list[str], names: list[str], text: str = "text") -> DataFrame:
    """keep, then n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed and the words, under names."""
    t, parts, w, lines, spots = fresh(docs, "q_text", "q_parts", "q_words", "q_lines", "q_windows")
    kept = [F.col(f"`{c}`") for c in keep]
    cut = docs.select(*kept, F.coalesce(F.col(f"`{text}`"), F.lit("")).alias(t), pieces(F.col(f"`{text}`")).alias(parts))
    one = cut.select(*kept, F.col(t), (F.size(parts) - 1).alias(parts), F.array_remove(F.col(parts), "").alias(w))
    n = F.size(w)
    window = F.transform(F.sequence(F.lit(1), n - 2), lambda i: F.xxhash64(F.get(F.col(w), i - 1), F.get(F.col(w), i), F.get(F.col(w), i + 1)))
    two = one.select("*", F.filter(F.split(F.col(t), "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias(lines), F.when(n > 3, window).alias(spots))
    # Only texts with a repeated window sort their windows; the others have as many distinct hashes as windows.
    placed = F.sort_array(F.transform(F.col(spots), lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    two = two.withColumn(spots, F.when(F.size(F.array_distinct(F.col(spots))) < F.size(spots), placed))
    o = F.col(spots)
    same = F.filter(o, lambda x, k: F.coalesce(F.get(o, k + 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(o, k - 1)["h"] == x["h"], F.lit(False)))
    held = F.size(F.array_distinct(F.flatten(F.transform(same, lambda x: F.array(x["i"], x["i"] + 1, x["i"] + 2)))))
    three = two.select(
        *kept,
        n.cast("long").alias(names[0]),
        (F.length(t) - F.col(parts)).cast("long").alias(names[1]),
        (F.length(t) - F.length(F.regexp_replace(F.col(t), r"[#*$%&|<>]", ""))).cast("long").alias(names[2]),
        (F.size(lines) - F.size(F.array_distinct(F.col(lines)))).cast("long").alias(names[3]),
        F.when(o.isNull(), 0).otherwise(held).cast("long").alias(names[4]),
        F.col(w).alias(names[6]),
    )
    failed = (F.col(names[0]) < LEAST_WORDS) | (F.col(names[4]) * 100 > F.col(names[0]) * REPEAT_PERCENT)
    return three.withColumn(names[5], failed)


def with_ids(docs: DataFrame, ids: DataFrame, id_col: str, text: str) -> DataFrame:
    """(d_text and ids' other columns) of the rows of docs whose id is in ids (column l_id, none null), by shuffle whatever their number.

    A map of BITS hashed ids, some kilobytes for 32,768 bits each, tells beforehand which rows can't be meant.
    """
    spot = lambda c: F.pmod(F.xxhash64(c.cast("long")), F.lit(BITS)) + 1
    parts = ids.select(spot(F.col("l_id")).alias("s")).groupBy(F.bitmap_bucket_number("s").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("s")).alias("m")).collect()
    maps = bytearray(BITS // 8)
    for r in parts:
        maps[(r["b"] - 1) * 4096 : r["b"] * 4096] = r["m"]
    d = docs.select(F.col(f"`{id_col}`").alias("d_id"), F.col(f"`{text}`").alias("d_text"))
    at = spot(F.col("d_id")) - 1
    byte = F.conv(F.hex(F.substring(F.lit(bytes(maps)), (F.floor(at / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    d = d.where(F.col("d_id").isNotNull() & (F.floor(byte / F.pow(F.lit(2), at % 8)) % 2 == 1))
    return d.join(ids.hint("shuffle_hash"), F.col("d_id").cast("long") == F.col("l_id"))


def gram_counts(texts: DataFrame, text: str) -> dict[int, int]:
    """Words and pairs by bucket; two counts a bucket at most come to the driver, whatever the corpus."""
    # the hashes are a column of their own, or each use of them would compute them again
    d = texts.select(hashes(words(F.col(f"`{text}`"))).alias("hs"))
    d = d.select(F.explode(pairs(F.col("hs"), lambda a, b: F.array(one_bucket(a), pair_bucket(a, b)))).alias("bs")).select(F.explode("bs").alias("b"))
    return {r["b"]: r["n"] for r in d.where(F.col("b").isNotNull()).groupBy("b").agg(F.count(F.lit(1)).alias("n")).collect()}


def weights(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text: str = "text") -> list[int]:
    """Thousandths of a nat for each bucket."""
    trusted = labels.where((F.col("quality") == 1) & (crc_mod(F.col("doc_id"), 2) == 0)).select(F.col("doc_id").cast("long").alias("l_id")).where(F.col("l_id").isNotNull()).distinct()
    raw, good = gram_counts(docs, text), gram_counts(with_ids(docs, trusted, id_col, text), "d_text")
    return ratios([raw.get(b, 0) for b in range(2 * BUCKETS)], [good.get(b, 0) for b in range(2 * BUCKETS)])


def ratios(raw: list[int], good: list[int]) -> list[int]:
    import math

    out = []
    for lo in (0, BUCKETS):
        r, g = sum(raw[lo : lo + BUCKETS]), sum(good[lo : lo + BUCKETS])
        for b in range(lo, lo + BUCKETS):
            x = 1000 * (math.log((good[b] + 1) / (g + BUCKETS)) - math.log((raw[b] + 1) / (r + BUCKETS))) if g else 0
            out.append(int(math.floor(x + 0.5)))
    return out


def scored(docs: DataFrame, w: list[int], keep: list[str], text: str = "text"):
    """docs' columns keep, the six base columns, score_sum and n_grams; also the names given to them.

    A generator hands the columns on: a filter on one of them stays above it. Pushed down it would repeat their expressions
    inside each other, for every element of every array.
    """
    names = fresh(docs, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "q_w", "score_sum", "n_grams", "kept")
    table_ = F.split(F.lit(",".join(map(str, w))), ",").cast("array<bigint>")  # folded to one literal by the optimizer
    base = base_columns(docs, keep, names, text)
    grams = F.when(F.col(names[0]) > 0, F.col(names[0]) * 2 - 1).otherwise(0)
    base = base.withColumn(names[6], hashes(F.col(names[6])))
    both = pairs(F.col(names[6]), lambda a, b: F.get(table_, one_bucket(a)) + F.coalesce(F.get(table_, pair_bucket(a, b)), F.lit(0)))
    total = F.aggregate(both, F.lit(0).cast("bigint"), lambda a, x: a + x)
    made = [*[F.col(n) for n in names[:6]], total.alias(names[7]), grams.cast("long").alias(names[8])]
    return base.select(*[F.col(f"`{c}`") for c in keep], F.inline(F.array(F.struct(*made)))), names


def threshold(docs: DataFrame, labels: DataFrame, w: list[int], id_col: str = "doc_id", text: str = "text") -> int | None:
    """The least mean weight, in thousandths, of a document that stays; None if the base rules alone decide.

    Counts by whole thousandths come to the driver; their number is bounded by the range of the weights.
    """
    lab = labels.where(F.col("quality").isin(0, 1) & (crc_mod(F.col("doc_id"), 2) == 1)).select(F.col("doc_id").cast("long").alias("l_id"), F.col("quality").alias("l_q")).where(F.col("l_id").isNotNull()).distinct()
    got, n = scored(with_ids(docs, lab, id_col, text), w, ["l_q"], "d_text")
    mean = F.floor(F.col(n[7]) / F.col(n[8]))
    rows = got.where(~F.col(n[5])).groupBy(mean.alias("m")).agg(F.sum("l_q").alias("good"), F.count(F.lit(1)).alias("all")).collect()
    return cut_of({r["m"]: (r["good"], r["all"] - r["good"]) for r in rows})


def cut_of(counts: dict[int, tuple[int, int]]) -> int | None:
    """The threshold for counts of good and bad documents by score."""
    goods, bads = sum(g for g, _ in counts.values()), sum(b for _, b in counts.values())
    best, cut, g, b = None, None, 0, 0
    for m in sorted(counts, reverse=True):
        g, b = g + counts[m][0], b + counts[m][1]
        if counts[m][0] and g * 100 >= goods * KEEP_PERCENT and (best is None or g * bads - b * goods >= best):
            best, cut = g * bads - b * goods, m
    below = [m for m, (_, x) in counts.items() if x and cut is not None and m < cut]
    return (cut + max(below) + 1) // 2 if below else None


def judged(docs: DataFrame, labels: DataFrame, keep: list[str] | None = None, id_col: str = "doc_id", text: str = "text"):
    """docs' columns keep, the six base columns, score_sum, n_grams and kept; also the names given to them."""
    w = weights(docs, labels, id_col, text)
    least = threshold(docs, labels, w, id_col, text)
    out, names = scored(docs, w, docs.columns if keep is None else keep, text)
    good = ~F.col(names[5])
    return out.withColumn(names[9], good if least is None else good & (F.col(names[7]) >= F.col(names[8]) * least)), names


def quality_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out, n = judged(docs, table(spark, sf_dir, "labels"), ["doc_id"])
    return out.select("doc_id", *n[:6], n[9], n[7], n[8])


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of docs that pass, with their columns."""
    out, n = judged(docs, labels)
    return out.where(F.col(n[9])).select(*[F.col(f"`{c}`") for c in docs.columns])


def oracle(docs: str = "documents", columns: str | None = None) -> str:
    """DuckDB SQL of quality_report, or of the rows kept with the columns named."""
    return f"""
    WITH texts AS (SELECT row_number() OVER () AS rid, *, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS ws FROM {docs}),
    toks AS (SELECT rid, doc_id, unnest(ws) AS w, unnest(range(1, len(ws) + 1)) AS i FROM texts),
    crc_table AS (SELECT list(v ORDER BY i) AS tab FROM (SELECT i, list_reduce(list_prepend(i, range(8)), lambda a, z: CASE WHEN a & 1 = 1 THEN xor(a >> 1, 3988292384) ELSE a >> 1 END) AS v FROM range(256) r(i))),
    vocab AS (SELECT w, xor(list_reduce(list_prepend(4294967295::BIGINT, list_transform(range(1, octet_length(encode(w))::BIGINT + 1), lambda k: ('0x' || substr(hex(encode(w)), (2 * k - 1)::BIGINT, 2))::BIGINT)), lambda a, b: xor(a >> 8, tab[(xor(a, b) & 255) + 1])), 4294967295) AS h FROM (SELECT DISTINCT w FROM toks UNION SELECT doc_id::VARCHAR FROM labels WHERE doc_id IS NOT NULL), crc_table),
    hashed AS (SELECT rid, doc_id, i, h, lead(h) OVER (PARTITION BY rid ORDER BY i) AS nxt FROM toks JOIN vocab USING (w)),
    grams AS (SELECT rid, doc_id, h % {BUCKETS} AS b FROM hashed UNION ALL SELECT rid, doc_id, (h * 31 + nxt) % {BUCKETS} + {BUCKETS} FROM hashed WHERE nxt IS NOT NULL),
    marked AS (SELECT DISTINCT doc_id, quality, h & 1 AS half FROM labels JOIN vocab ON labels.doc_id::VARCHAR = vocab.w WHERE quality IN (0, 1)),
    good AS (SELECT doc_id FROM marked WHERE quality = 1 AND half = 0),
    cells AS (SELECT r.b, count(rid) AS raw, count(good.doc_id) AS trusted FROM (SELECT unnest(range(0, {2 * BUCKETS})) AS b) r LEFT JOIN grams ON grams.b = r.b LEFT JOIN good ON good.doc_id = grams.doc_id GROUP BY r.b),
    wts AS (SELECT b, CASE WHEN sum(trusted) OVER p = 0 THEN 0 ELSE floor(1000 * (ln((trusted + 1)::DOUBLE / (sum(trusted) OVER p + {BUCKETS})::DOUBLE) - ln((raw + 1)::DOUBLE / (sum(raw) OVER p + {BUCKETS})::DOUBLE)) + 0.5) END::BIGINT AS x FROM cells WINDOW p AS (PARTITION BY b >= {BUCKETS})),
    sums AS (SELECT rid, sum(x)::BIGINT AS score_sum, count(*) AS n_grams FROM grams JOIN wts USING (b) GROUP BY rid),
    win AS (SELECT rid, i, w || ' ' || lead(w) OVER p || ' ' || lead(w, 2) OVER p AS g FROM toks WINDOW p AS (PARTITION BY rid ORDER BY i)),
    twice AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, g) AS n FROM win WHERE g IS NOT NULL) WHERE n > 1),
    rep AS (SELECT rid, count(DISTINCT i + k) AS n FROM twice, range(3) r(k) GROUP BY rid),
    lines AS (SELECT rid, unnest(string_split(t, chr(10))) AS l FROM texts),
    dup AS (SELECT rid, count(*) - count(DISTINCT l) AS n FROM lines WHERE regexp_matches(l, '[^\\x20\\x09-\\x0D]') GROUP BY rid),
    base AS (SELECT texts.*, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars, (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols, coalesce(dup.n, 0)::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words,
        coalesce(score_sum, 0)::BIGINT AS score_sum, coalesce(n_grams, 0)::BIGINT AS n_grams FROM texts LEFT JOIN dup USING (rid) LEFT JOIN rep USING (rid) LEFT JOIN sums USING (rid)),
    failing AS (SELECT *, n_words < {LEAST_WORDS} OR 100 * n_repeat_words > {REPEAT_PERCENT} * n_words AS base_failed FROM base),
    held AS (SELECT floor(score_sum::DOUBLE / n_grams)::BIGINT AS m, sum(quality) AS good, count(*) - sum(quality) AS bad FROM failing JOIN marked ON marked.doc_id = failing.doc_id AND half = 1 WHERE NOT base_failed GROUP BY m),
    gains AS (SELECT m, good > 0 AND sum(good) OVER d * 100 >= sum(good) OVER () * {KEEP_PERCENT} AS fits, sum(good) OVER d * sum(bad) OVER () - sum(bad) OVER d * sum(good) OVER () AS gain FROM held WINDOW d AS (ORDER BY m DESC)),
    cut AS (SELECT min(m) AS m FROM gains WHERE fits AND gain = (SELECT max(gain) FROM gains WHERE fits)),
    least AS (SELECT floor((cut.m + (SELECT max(m) FROM held WHERE bad > 0 AND m < cut.m) + 1)::DOUBLE / 2)::BIGINT AS least FROM cut),
    verdict AS (SELECT failing.*, NOT base_failed AND coalesce(score_sum >= n_grams * least, true) AS kept FROM failing, least)
    """ + (f"SELECT {columns} FROM verdict WHERE kept" if columns else "SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, score_sum, n_grams FROM verdict")
