"""Quality rules, native: counts of words, signs and repeats, then divergence from language references.

Two histograms of a text, of character classes and of common words, are compared by Jensen-Shannon distance with those of
its language, taken from all other texts that pass the base rules (of all languages where its own has too few words). How far is too far comes from the spread of
these distances in the language itself. Only DataFrame functions: no Python runs on executors.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from superstep.llm.common import SPACES, words_of
from superstep.plans.lineage import cut

#: Common words of each language of the corpus.
COMMON = {
    "de": ["der", "die", "das", "und", "ist", "nicht", "ein", "eine", "zu", "mit", "auf", "sich", "von", "den"],
    "en": ["the", "of", "and", "to", "in", "is", "that", "it", "for", "was", "with", "as", "on", "are"],
    "es": ["el", "la", "de", "que", "y", "en", "los", "del", "se", "las", "por", "un", "para", "con"],
    "fr": ["le", "la", "les", "de", "des", "et", "en", "un", "une", "du", "que", "est", "pour", "dans"],
}
CLASSES = ("letters", "digits", "spaces", "signs", "marks", "other")
WORDS = sorted({w for words in COMMON.values() for w in words})
#: A text is judged by characters and by words only if it has so many, and against a reference of so many words.
MIN_CHARS, MIN_WORDS, MIN_REFERENCE = 200, 50, 1000
#: Limits come from a language's own distances if it has so many judged texts, else from those of all.
MIN_JUDGED = 50
#: Characters: a distance beyond the median by so much, or by so many times the upper quartile's distance from the median, if that is more, is too far.
CHARS_MARGIN, CHARS_TIMES = 0.15, 8
#: Words: chance alone moves a text of n words by about 1 / sqrt(n), so distances are compared times sqrt(n); but none up to the first number is too far.
WORDS_LEAST, WORDS_TIMES = 0.12, 6
#: Languages in the table of references up to which it is broadcast; beyond, it is joined.
FEW_LANGUAGES = 10_000


def features(docs: DataFrame, text: str = "text", lang: str = "lang", id_col: str = "doc_id") -> DataFrame:
    """Per row: ``id_col, lang``, the base counts, and the two histograms as arrays. A null text is empty."""
    rows = docs.select(docs[id_col].alias("__id"), docs[lang].alias("__lang"), F.coalesce(docs[text], F.lit("")).alias("__text"))
    rows = rows.withColumn("__words", words_of(F.col("__text")))
    rows = rows.withColumn("__n", F.size("__words"))
    # Repeats. Most texts have none, which their windows' hashes show at once. Else hashes are sorted as longs, the window's place in the lower bits:
    # neighbours with equal upper bits are candidates (no true repeat is missed), and these few are sorted by their words, so that the count is exact.
    rows = rows.withColumn("__bits", F.ceil(F.log2(F.col("__n") + F.lit(2))).cast("int"))
    windows = F.transform("__words", lambda w, i: F.xxhash64(w, F.get("__words", i + 1), F.get("__words", i + 2)))
    rows = rows.withColumn("__hashes", F.slice(windows, F.lit(1), F.greatest(F.col("__n") - 2, F.lit(0))))
    none = F.array().cast("array<bigint>")
    rows = rows.withColumn("__some", F.when(F.size(F.array_distinct("__hashes")) < F.size("__hashes"), F.col("__hashes")).otherwise(none))
    rows = rows.withColumn("__keys", F.sort_array(F.transform("__some", lambda h, i: F.call_function("shiftleft", h, F.col("__bits")).bitwiseOR(i.cast("bigint")))))
    upper = lambda k: F.call_function("shiftrightunsigned", k, F.col("__bits"))
    alike = lambda k, i: F.coalesce(upper(k) == upper(F.get("__keys", i - 1)), F.lit(False)) | F.coalesce(upper(k) == upper(F.get("__keys", i + 1)), F.lit(False))
    rows = rows.withColumn("__close", F.filter("__keys", alike))
    place = lambda k: k.bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("__bits")) - F.lit(1)).cast("int")
    rows = rows.withColumn("__spelled", F.sort_array(F.transform("__close", lambda k: F.struct(F.concat_ws(" ", F.slice("__words", place(k) + 1, F.lit(3))).alias("w"), place(k).alias("at")))))
    equal = lambda s, i: F.coalesce(s["w"] == F.get("__spelled", i - 1)["w"], F.lit(False)) | F.coalesce(s["w"] == F.get("__spelled", i + 1)["w"], F.lit(False))
    rows = rows.withColumn("__twice", F.sort_array(F.transform(F.filter("__spelled", equal), lambda s: s["at"])))
    covered = F.aggregate(F.transform("__twice", lambda p, i: F.least(F.lit(3), F.coalesce(F.get("__twice", i + 1), p + 3) - p)), F.lit(0), lambda a, x: a + x)
    # lines
    lines = F.filter(F.split("__text", "\n"), lambda x: F.regexp_like(x, F.lit("[^\\x20\\x09-\\x0D]")))
    rows = rows.withColumn("__lines", lines)
    # characters: each step looks only at what the last has left
    rows = rows.withColumn("__no_letters", F.regexp_replace("__text", "\\p{L}+", ""))
    rows = rows.withColumn("__no_spaces", F.regexp_replace("__no_letters", SPACES, ""))
    rows = rows.withColumn("__no_digits", F.regexp_replace("__no_spaces", "[0-9]+", ""))
    rows = rows.withColumn("__no_signs", F.regexp_replace("__no_digits", "[#*$%&|<>]+", ""))
    rows = rows.withColumn("__no_marks", F.regexp_replace("__no_signs", "[!-/:-@\\[-`{-~]+", ""))
    left = [F.length(c) for c in ("__text", "__no_letters", "__no_digits", "__no_signs", "__no_marks", "__no_spaces")]
    total, no_letters, no_digits, no_signs, no_marks, no_spaces = left
    chars = F.array(*(c.cast("double") for c in (total - no_letters, no_spaces - no_digits, no_letters - no_spaces, no_digits - no_signs, no_signs - no_marks, no_marks)))
    # common words as they stand in running text, lower-case and without marks
    rows = rows.withColumn("__hits", F.filter("__words", lambda w: w.isin(WORDS)))
    words = F.transform(F.array(*map(F.lit, WORDS)), lambda c: (F.size("__hits") - F.size(F.call_function("array_remove", F.col("__hits"), c))).cast("double"))
    return rows.select(
        F.col("__id").alias(id_col), F.col("__lang").alias("lang"), F.col("__n").cast("bigint").alias("n_words"), F.length(F.array_join("__words", "")).cast("bigint").alias("word_chars"),
        (no_digits - no_signs).cast("bigint").alias("n_symbols"), (F.size("__lines") - F.size(F.array_distinct("__lines"))).cast("bigint").alias("n_dup_lines"),
        covered.cast("bigint").alias("n_repeat_words"), chars.alias("chars"), words.alias("words"),
    )


def _js(p: Column, q: Column, total: Column, q_total: Column) -> Column:
    """Jensen-Shannon distance (base 2, 0 to 1) of two arrays of counts, of ``total`` and ``q_total``: the entropy of the mean less the mean of the entropies."""
    least = F.lit(1e-300)
    own = lambda x: x * F.log2(F.greatest(x, least))
    shares = F.zip_with(F.transform(p, lambda n: n / total), F.transform(q, lambda n: n / q_total), lambda a, b: (own(a) + own(b)) / 2 - own((a + b) / 2))
    return F.sqrt(F.greatest(_sum(shares), F.lit(0.0)))


def _sum(array: Column) -> Column:
    return F.aggregate(array, F.lit(0.0), lambda a, x: a + x)


def distances(rows: DataFrame) -> DataFrame:
    """``rows`` (of ``features``, with ``failed``) with ``js_chars`` and ``js_words``, rounded to six digits; null where the text or its reference is too short.

    The reference of a text is its language's sum over texts that pass the base rules, less the text itself; all languages together where that leaves fewer than
    ``MIN_REFERENCE`` words or there is no language.
    """
    mine = F.concat("chars", "words", F.array(F.col("n_words").cast("double")))
    parts = rows.filter("NOT failed").select("lang", F.posexplode(mine).alias("at", "v")).groupBy("lang", "at").agg(F.sum("v").alias("v"))
    refs = cut(parts.groupBy("lang").agg(F.sort_array(F.collect_list(F.struct("at", "v")))["v"].alias("ref")))  # a row for each language, an array as long as its histograms
    last = len(CLASSES) + len(WORDS) + 1
    every = {r["at"]: r["v"] for r in refs.select(F.posexplode("ref").alias("at", "v")).groupBy("at").agg(F.sum("v").alias("v")).collect()}
    known = refs.filter("lang IS NOT NULL").select(F.col("lang").alias("__ref_lang"), F.col("ref").alias("__ref"))
    known = F.broadcast(known) if known.limit(FEW_LANGUAGES + 1).count() <= FEW_LANGUAGES else known
    joined = rows.join(known, rows["lang"] == known["__ref_lang"], "left").drop("__ref_lang")
    joined = joined.withColumn("__own", F.when(F.col("failed"), F.transform(mine, lambda x: F.lit(0.0))).otherwise(mine))
    enough = F.coalesce(F.element_at("__ref", last) - F.element_at("__own", last) >= MIN_REFERENCE, F.lit(False))
    whole = F.array(*(F.lit(float(every.get(k, 0.0))) for k in range(last)))
    joined = joined.withColumn("__rest", F.zip_with(F.when(enough, F.col("__ref")).otherwise(whole), "__own", lambda a, b: a - b))
    by_class, by_word, n = F.slice("__rest", 1, len(CLASSES)), F.slice("__rest", len(CLASSES) + 1, len(WORDS)), F.element_at("__rest", last)
    joined = joined.withColumn("__n", n).withColumn("__n_chars", _sum(F.col("chars"))).withColumn("__r_chars", _sum(by_class))
    other = lambda total, hits: F.array(F.greatest(total - _sum(hits), F.lit(0.0)))
    n_words = F.col("n_words").cast("double")
    by_chars = _js(F.col("chars"), by_class, F.greatest("__n_chars", F.lit(1.0)), F.greatest("__r_chars", F.lit(1.0)))
    by_words = _js(F.concat("words", other(n_words, F.col("words"))), F.concat(by_word, other(n, by_word)), F.greatest(n_words, F.lit(1.0)), F.greatest(n, F.lit(1.0)))
    there = F.col("__n") >= MIN_REFERENCE
    out = joined.withColumn("js_chars", F.when(there & (F.col("__n_chars") >= MIN_CHARS), F.round(by_chars, 6))).withColumn("js_words", F.when(there & (F.col("n_words") >= MIN_WORDS), F.round(by_words, 6)))
    return out.drop("__ref", "__own", "__rest", "__n", "__n_chars", "__r_chars")


def _quartiles(bins: DataFrame, keys: list[str]) -> DataFrame:
    """``keys, half, three, texts``: median and upper quartile over counted bins, and the number of texts. Only bins are ordered, a few thousand a language."""
    counted = bins.groupBy(*keys, "bin", "width").agg(F.sum("k").alias("k"))
    placed = counted.withColumn("upto", F.sum("k").over(Window.partitionBy(*keys).orderBy("bin"))).withColumn("texts", F.sum("k").over(Window.partitionBy(*keys)))
    at = lambda share: F.min(F.when(F.col("upto") * 4 >= share * F.col("texts"), F.col("bin") / F.col("width")))
    return placed.groupBy(*keys).agg(at(2).alias("half"), at(3).alias("three"), F.first("texts").alias("texts"))


def judge(docs: DataFrame, text: str = "text", lang: str = "lang", id_col: str = "doc_id") -> DataFrame:
    """``id_col, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept`` and both distances, for every row.

    ``base_failed``: under 50 words, or more than half of them in repeated windows. ``kept``: not failed, and neither distance too far; a text
    too short for a histogram, or one without a reference, isn't judged by it. A text is never part of its own reference, so a lone text of a language is compared with all others.
    A null text is empty; a null language is compared with all; repeated rows stay repeated; an empty table gives an empty result.
    """
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    rows = distances(cut(features(docs, text, lang, id_col).withColumnRenamed(id_col, "__id").withColumn("failed", failed)))  # texts are read once
    rows = cut(rows.drop("chars", "words"))
    scaled = F.round(F.col("js_words") * F.sqrt(F.col("n_words").cast("double")), 6)
    binned = F.array(*(F.struct(F.lit(kind).alias("kind"), F.floor(value * width).alias("bin"), F.lit(float(width)).alias("width")) for kind, value, width in (("chars", F.col("js_chars"), 10_000), ("words", scaled, 100))))
    bins = rows.filter("NOT failed").select("lang", F.explode(binned).alias("b")).select("lang", "b.*").filter("bin IS NOT NULL")
    bins = cut(bins.groupBy("kind", "lang", "bin", "width").agg(F.count("*").alias("k")))
    whole = {r["kind"]: r for r in _quartiles(bins, ["kind"]).collect()}  # two rows
    own = _quartiles(bins.filter("lang IS NOT NULL"), ["kind", "lang"]).filter(F.col("texts") >= MIN_JUDGED)
    pick = lambda kind, q: F.max(F.when(F.col("kind") == kind, F.col(q))).alias(f"__{kind}_{q}")
    own = cut(own.groupBy(F.col("lang").alias("__of")).agg(*(pick(kind, q) for kind in ("chars", "words") for q in ("half", "three"))))
    own = F.broadcast(own) if own.limit(FEW_LANGUAGES + 1).count() <= FEW_LANGUAGES else own
    rows = rows.join(own, rows["lang"] == own["__of"], "left")
    limits = {kind: [F.coalesce(F.col(f"__{kind}_{q}"), F.lit(whole[kind][q] if kind in whole else None).cast("double")) for q in ("half", "three")] for kind in ("chars", "words")}
    (half, three), (w_half, w_three) = limits["chars"], limits["words"]
    chars_far = F.coalesce(F.col("js_chars") > half + F.greatest(F.lit(CHARS_MARGIN), CHARS_TIMES * (three - half)), F.lit(False))
    words_far = F.coalesce((F.col("js_words") > WORDS_LEAST) & (scaled > w_half + WORDS_TIMES * (w_three - w_half)), F.lit(False))
    kept = ~F.col("failed") & ~chars_far & ~words_far
    return rows.select(F.col("__id").alias(id_col), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", F.col("failed").alias("base_failed"), kept.alias("kept"), "js_chars", "js_words")


def _listed(words: list[str]) -> str:
    return "[" + ", ".join(f"'{w}'" for w in words) + "]"


C, W, N = len(CLASSES), len(WORDS), len(CLASSES) + len(WORDS) + 1
#: The query's result in DuckDB's SQL over ``documents``.
SQL = f"""
WITH base AS (SELECT row_number() OVER () AS k, doc_id, lang, coalesce(text, '') AS t FROM documents),
split AS (SELECT *, list_filter(regexp_split_to_array(t, '[\\x20\\x09-\\x0D]+'), lambda w: w <> '') AS ws, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls FROM base),
windows AS (SELECT k, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS w FROM (SELECT k, ws, unnest(range(1, len(ws) - 1)) AS i FROM split)),
twice AS (SELECT k, i FROM (SELECT k, i, count(*) OVER (PARTITION BY k, w) AS n FROM windows) WHERE n > 1),
covered AS (SELECT k, count(DISTINCT j) AS n FROM (SELECT k, unnest([i, i + 1, i + 2]) AS j FROM twice) GROUP BY k),
steps AS (
  SELECT *, regexp_replace(t, '\\p{{L}}+', '', 'g') AS a, regexp_replace(regexp_replace(t, '\\p{{L}}+', '', 'g'), '[\\x20\\x09-\\x0D]+', '', 'g') AS b FROM split),
more AS (SELECT *, regexp_replace(b, '[0-9]+', '', 'g') AS c FROM steps),
signs AS (SELECT *, regexp_replace(c, '[#*$%&|<>]+', '', 'g') AS d FROM more),
marks AS (SELECT *, regexp_replace(d, '[!-/:-@\\[-`{{-~]+', '', 'g') AS e, list_filter(ws, lambda w: list_contains({_listed(WORDS)}, w)) AS hits FROM signs),
f AS (
  SELECT m.doc_id, m.lang, len(ws) AS n_words, length(array_to_string(ws, '')) AS word_chars, length(c) - length(d) AS n_symbols, len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(v.n, 0) AS n_repeat_words,
    [length(t) - length(a), length(b) - length(c), length(a) - length(b), length(c) - length(d), length(d) - length(e), length(e)]::DOUBLE[] AS chars,
    list_transform({_listed(WORDS)}, lambda w: len(list_filter(hits, lambda h: h = w)))::DOUBLE[] AS words
  FROM marks m LEFT JOIN covered v USING (k)),
g AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS failed, list_concat(list_concat(chars, words), [n_words::DOUBLE]) AS mine FROM f),
parts AS (SELECT lang, k, sum(v) AS v FROM (SELECT lang, unnest(mine) AS v, unnest(range(1, len(mine) + 1)) AS k FROM g WHERE NOT failed) GROUP BY lang, k),
refs AS (SELECT lang, list(v ORDER BY k) AS ref FROM parts WHERE lang IS NOT NULL GROUP BY lang),
every AS (SELECT list(v ORDER BY k) AS ref FROM (SELECT k, sum(v) AS v FROM parts GROUP BY k)),
base_of AS (
  SELECT g.*, CASE WHEN failed THEN list_transform(mine, lambda x: 0.0::DOUBLE) ELSE mine END AS own, refs.ref AS own_ref,
    coalesce((SELECT ref FROM every), list_transform(mine, lambda x: 0.0::DOUBLE)) AS all_ref
  FROM g LEFT JOIN refs ON g.lang = refs.lang),
chosen AS (SELECT *, CASE WHEN coalesce(own_ref[{N}] - own[{N}] >= {MIN_REFERENCE}, false) THEN own_ref ELSE all_ref END AS ref FROM base_of),
rest AS (SELECT *, list_transform(range(1, {N} + 1), lambda i: ref[i] - own[i]) AS r FROM chosen),
shaped AS (
  SELECT *, r[{N}] AS rn, list_sum(chars) AS nc, list_append(words, greatest(n_words - list_sum(words), 0)) AS pw, r[1:{C}] AS rc,
    list_append(r[{C} + 1:{C} + {W}], greatest(r[{N}] - list_sum(r[{C} + 1:{C} + {W}]), 0)) AS rw
  FROM rest),
pairs AS (
  SELECT *, list_transform(range(1, {C} + 1), lambda i: [chars[i] / greatest(nc, 1), rc[i] / greatest(list_sum(rc), 1)]) AS pc,
    list_transform(range(1, {W} + 2), lambda i: [pw[i] / greatest(n_words, 1), rw[i] / greatest(rn, 1)]) AS px
  FROM shaped),
js AS (
  SELECT *, CASE WHEN rn >= {MIN_REFERENCE} AND nc >= {MIN_CHARS} THEN round(sqrt(greatest(list_sum(list_transform(pc, lambda x: CASE WHEN x[1] > 0 THEN x[1] * log2(x[1] / ((x[1] + x[2]) / 2)) ELSE 0 END + CASE WHEN x[2] > 0 THEN x[2] * log2(x[2] / ((x[1] + x[2]) / 2)) ELSE 0 END)) / 2, 0)), 6) END AS js_chars,
    CASE WHEN rn >= {MIN_REFERENCE} AND n_words >= {MIN_WORDS} THEN round(sqrt(greatest(list_sum(list_transform(px, lambda x: CASE WHEN x[1] > 0 THEN x[1] * log2(x[1] / ((x[1] + x[2]) / 2)) ELSE 0 END + CASE WHEN x[2] > 0 THEN x[2] * log2(x[2] / ((x[1] + x[2]) / 2)) ELSE 0 END)) / 2, 0)), 6) END AS js_words
  FROM pairs),
far AS (SELECT *, round(js_words * sqrt(n_words::DOUBLE), 6) AS far FROM js),
bins AS (
  SELECT 'c' AS kind, lang, floor(js_chars * 10000) AS bin, 10000 AS width FROM far WHERE NOT failed AND js_chars IS NOT NULL
  UNION ALL SELECT 'w', lang, floor(far * 100), 100 FROM far WHERE NOT failed AND far IS NOT NULL),
own_bins AS (SELECT kind, lang, bin / width AS edge, rank() OVER (PARTITION BY kind, lang ORDER BY bin) + count(*) OVER (PARTITION BY kind, lang, bin) - 1 AS upto, count(*) OVER (PARTITION BY kind, lang) AS n FROM bins WHERE lang IS NOT NULL),
all_bins AS (SELECT kind, bin / width AS edge, rank() OVER (PARTITION BY kind ORDER BY bin) + count(*) OVER (PARTITION BY kind, bin) - 1 AS upto, count(*) OVER (PARTITION BY kind) AS n FROM bins),
own_limits AS (SELECT kind, lang, min(edge) FILTER (upto * 4 >= 2 * n) AS half, min(edge) FILTER (upto * 4 >= 3 * n) AS three FROM own_bins GROUP BY kind, lang HAVING max(n) >= {MIN_JUDGED}),
all_limits AS (SELECT kind, min(edge) FILTER (upto * 4 >= 2 * n) AS half, min(edge) FILTER (upto * 4 >= 3 * n) AS three FROM all_bins GROUP BY kind),
limited AS (
  SELECT far.*, coalesce(c.half, ac.half) AS ch, coalesce(c.three, ac.three) AS ct, coalesce(w.half, aw.half) AS wh, coalesce(w.three, aw.three) AS wt
  FROM far LEFT JOIN own_limits c ON c.kind = 'c' AND c.lang = far.lang LEFT JOIN own_limits w ON w.kind = 'w' AND w.lang = far.lang
  LEFT JOIN all_limits ac ON ac.kind = 'c' LEFT JOIN all_limits aw ON aw.kind = 'w')
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines, n_repeat_words::BIGINT AS n_repeat_words,
  failed AS base_failed, NOT failed AND NOT coalesce(js_chars > ch + greatest({CHARS_MARGIN}, {CHARS_TIMES} * (ct - ch)), false)
    AND NOT coalesce(js_words > {WORDS_LEAST} AND far > wh + {WORDS_TIMES} * (wt - wh), false) AS kept, js_chars, js_words
FROM limited"""
