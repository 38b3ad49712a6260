"""Mixing sources to target weights by Pareto order sampling.

A document's expected number of copies goes with its inclusion weight (by default the binary digits of its size, so that longer documents are taken a little more often), is at
most three, and is solved so that a source's words sum up to its target. Its whole part is certain; for the
rest, every document of the source gets a random number u from a hash of its id and is ranked by (u / (1 - u)) / (p / (1 - p)),
random odds over inclusion odds, and the first in that order are taken until the source has its words.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from superstep.llm.common import words_of
from superstep.plans.lineage import cut

#: No source takes more than this many times its size.
MOST = 3
#: Cells of the ranks by which a source's cut-off is found.
CELLS = 4096
#: Sources are a driver-side table; more than this many is an error.
MAX_SOURCES = 1_000_000
#: Inclusion weights given by a column are taken to three digits, from the first to the second.
LEAST_ODDS, MOST_ODDS = 0.001, 1000.0
#: Rows of the table of sources and weights up to which it is broadcast; beyond, it is joined.
BROADCAST_ROWS = 1_000_000


def word_count(text: Column) -> Column:
    """Words of a text, 0 for null."""
    return F.size(words_of(text)).cast("bigint")


def targets(sizes: list[tuple[str | None, int]], weights: tuple[float, ...] = (1, 2, 3), most: int = MOST) -> dict[str | None, float]:
    """Words due from each source: shares by weight of all words, none above ``most`` times its size, what is over shared again.

    Weights go round over sources by code point, null last. Reshared until nothing is above, that is min(most * size, level * weight)
    for one level; it is found over sources in order of the level at which each is full.
    """
    named = sorted(sizes, key=lambda x: (x[0] is None, x[0] or ""))
    rows = [(name, size, weights[k % len(weights)]) for k, (name, size) in enumerate(named)]
    total, full, out = sum(size for _, size, _ in rows), 0, {}
    weight = sum(w for *_, w in rows)
    for name, size, w in sorted(rows, key=lambda r: (most * r[1] / r[2], r[0] is None, r[0] or "")):
        if w * (total - full) / weight >= most * size:
            out[name] = float(most * size)
            full, weight = full + most * size, weight - w
        else:
            out[name] = w * (total - full) / weight
    return out


def uniform(id_col: Column, text: Column, seed: str) -> Column:
    """A number in (0, 1) from a hash of the id, or of the text where there is none: the same in every run."""
    own = F.coalesce(id_col.cast("string"), F.md5(text.cast("binary")), F.lit(""))
    return (F.conv(F.substring(F.md5(F.concat(F.lit(seed + ":"), own)), 1, 12), 16, 10).cast("bigint") + F.lit(0.5)) / F.lit(float(1 << 48))


def shares(rows: DataFrame, plan: DataFrame, most: int) -> DataFrame:
    """``__of, __weight, source_size, target, __whole, __part, __rest``: for each source and weight the certain copies and the part of one more, and the words the parts should give.

    Copies are min(most, level * weight). The level of a source is the one for the greatest weight that stays below ``most``: what is
    due beside the documents above it, over the weighted words of those up to it. Only one row for each source and weight is ordered.
    """
    sums = rows.groupBy("__source", "__weight").agg(F.sum("size").alias("s"))
    table = sums.join(plan, sums["__source"].eqNullSafe(plan["__name"])).drop("__name")
    by = Window.partitionBy("__source")
    above = F.coalesce(F.sum("s").over(by.orderBy(F.desc("__weight")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    below = F.sum(F.col("s") * F.col("__weight")).over(by.orderBy("__weight").rowsBetween(Window.unboundedPreceding, 0))
    level = (F.col("target") - most * above) / below
    table = table.withColumn("__level", F.when((below > 0) & (level * F.col("__weight") < most), level))
    level = F.max_by("__level", F.when(F.col("__level").isNotNull(), F.col("__weight"))).over(by)
    copies = F.when(F.col("source_size") == 0, 0.0).when(F.col("target") >= most * F.col("source_size"), float(most)).otherwise(F.least(F.lit(float(most)), F.coalesce(level, F.lit(float(most))) * F.col("__weight")))
    table = table.withColumn("__copies", copies).withColumn("__whole", F.floor("__copies"))
    rest = F.col("target") - F.sum(F.col("__whole") * F.col("s")).over(by)
    return table.select(F.col("__source").alias("__of"), F.col("__weight").alias("__of_weight"), "source_size", "target", "__whole", (F.col("__copies") - F.col("__whole")).alias("__part"), rest.alias("__rest"))


def mix(
    docs: DataFrame, weights: tuple[float, ...] = (1, 2, 3), text: str = "text", source: str = "source", id_col: str = "doc_id", carry: tuple[str, ...] = (), odds: str | None = None, seed: str = "mix", most: int = MOST
) -> DataFrame:
    """``id_col, size, source_size, target, taken`` (and ``carry`` columns) for every row; ``taken / size`` is its number of copies, ``most`` at most.

    ``odds``: a column of inclusion weights within a source (null, not a number or not positive: 1; else taken to three digits within ``LEAST_ODDS`` and ``MOST_ODDS``); without it the binary digits of a document's size.
    A null text has size 0 and is never taken; a null source is a source, the last; repeated rows are rows of their own; a null id is ranked by its text.
    The cut-off of a source comes from sums over ``CELLS`` cells of rank, then the order inside one cell: no source is
    sorted in one task, and no row is dropped. Sources (a table of names and sizes) pass through the driver.
    """
    given = docs[odds].cast("double") if odds else None
    weight = F.length(F.bin("size")).cast("bigint") if odds is None else F.round(F.least(F.greatest(F.when(given.isNotNull() & ~F.isnan(given) & (given > 0), given).otherwise(1.0), F.lit(LEAST_ODDS)), F.lit(MOST_ODDS)) * 1000).cast("bigint")
    rows = docs.select(
        docs[id_col].alias("__id"), docs[source].alias("__source"), word_count(docs[text]).alias("size"), uniform(docs[id_col], docs[text], seed).alias("__u"),
        *([weight.alias("__weight")] if odds else []), *(docs[c].alias(f"__carry{k}") for k, c in enumerate(carry)),
    )
    rows = cut(rows if odds else rows.withColumn("__weight", weight))  # words are counted once
    sums = rows.groupBy("__source").agg(F.sum("size").alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(sums) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    due = targets([(r["__source"], r["n"]) for r in sums], weights, most)
    plan = F.broadcast(docs.sparkSession.createDataFrame([(r["__source"], r["n"], due[r["__source"]]) for r in sums], "__name string, source_size bigint, target double"))
    table = cut(shares(rows, plan, most))
    table = F.broadcast(table) if table.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else table
    # random odds over inclusion odds; brought into (0, 1), the order is the same
    random = F.col("__u") / (1 - F.col("__u")) * ((1 - F.col("__part")) / F.col("__part"))
    ranked = rows.join(table, rows["__source"].eqNullSafe(table["__of"]) & (rows["__weight"] == table["__of_weight"])).withColumn("__q", F.when(F.col("__part") > 0, random / (1 + random)).otherwise(1.0))
    ranked = ranked.withColumn("__cell", F.least(F.floor(F.col("__q") * CELLS), F.lit(CELLS - 1)).cast("int"))
    cells = ranked.groupBy("__of", "__cell").agg(F.sum(F.when(F.col("__part") > 0, F.col("size")).otherwise(0)).alias("__words"), F.first("__rest").alias("__cell_rest"))
    up_to = F.sum("__words").over(Window.partitionBy("__of").orderBy("__cell"))
    cells = cells.select(F.col("__of").alias("__cell_of"), F.col("__cell").alias("__cell_no"), (up_to - F.col("__words")).alias("__before"), up_to.alias("__through"), "__cell_rest")
    edge = cells.filter("__before < __cell_rest AND __through >= __cell_rest")
    edge = F.broadcast(edge.groupBy("__cell_of").agg(F.min_by(F.struct("__cell_no", "__before"), "__cell_no").alias("e")).select("__cell_of", "e.*"))  # one row a source; a cell that ends at the rest is the edge
    marked = ranked.join(edge, ranked["__of"].eqNullSafe(edge["__cell_of"]), "left")
    no_edge = F.col("__cell_no").isNull() & (F.col("__rest") > 0)  # the rest is more than all of it
    clear = (F.col("__part") > 0) & ((F.col("__cell") < F.col("__cell_no")) | no_edge)
    on_edge = F.coalesce((F.col("__cell") == F.col("__cell_no")) & (F.col("__part") > 0), F.lit(False))
    inside = Window.partitionBy("__of").orderBy("__q", "__id", "size").rowsBetween(Window.unboundedPreceding, -1)
    earlier = F.col("__before") + F.coalesce(F.sum("size").over(inside), F.lit(0))
    sure = marked.filter(~on_edge).withColumn("__extra", F.when(clear, 1).otherwise(0))
    close = marked.filter(on_edge).withColumn("__extra", F.when(earlier + F.col("size") / 2 <= F.col("__rest"), 1).otherwise(0))
    taken = F.least(F.col("__whole") + F.col("__extra"), F.lit(most)) * F.col("size")
    return sure.unionByName(close).select(F.col("__id").alias(id_col), "size", "source_size", "target", taken.cast("bigint").alias("taken"), *(F.col(f"__carry{k}").alias(c) for k, c in enumerate(carry)))


#: The same mix in DuckDB's SQL, over a table ``documents``.
SQL = """
WITH sized AS (
  SELECT doc_id, source, len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda w: w <> ''))::BIGINT AS size,
         (('0x' || substr(md5('mix:' || coalesce(doc_id::VARCHAR, md5(text), '')), 1, 12))::BIGINT + 0.5::DOUBLE) / 281474976710656.0::DOUBLE AS u
  FROM documents),
docs AS (SELECT *, length(bin(size))::BIGINT AS w FROM sized),
sources AS (SELECT source, sum(size)::BIGINT AS n, ((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::DOUBLE AS w FROM docs GROUP BY source),
filling AS (
  SELECT *, sum(n) OVER () AS total, coalesce(sum(3 * n) OVER before, 0) AS filled, sum(w) OVER () - coalesce(sum(w) OVER before, 0) AS left_w
  FROM sources WINDOW before AS (ORDER BY 3 * n / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
opened AS (SELECT *, w * (total - filled)::DOUBLE / left_w >= 3 * n AS is_full FROM filling),
level AS (SELECT filled, left_w FROM opened WHERE NOT is_full ORDER BY 3 * n / w, source NULLS LAST LIMIT 1),
due AS (SELECT source, n, CASE WHEN is_full THEN (3 * n)::DOUBLE ELSE w * (total - (SELECT filled FROM level))::DOUBLE / (SELECT left_w FROM level) END AS target FROM opened),
sums AS (SELECT d.source, d.w, sum(d.size)::BIGINT AS s, any_value(p.n) AS n, any_value(p.target) AS target FROM docs d JOIN due p ON d.source IS NOT DISTINCT FROM p.source GROUP BY d.source, d.w),
around AS (
  SELECT *, coalesce(sum(s) OVER (PARTITION BY source ORDER BY w DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE AS above, (sum(s * w) OVER (PARTITION BY source ORDER BY w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))::DOUBLE AS below
  FROM sums),
levels AS (SELECT source, arg_max((target - 3 * above) / below, w) AS level FROM around WHERE below > 0 AND (target - 3 * above) / below * w < 3 GROUP BY source),
copied AS (
  SELECT a.*, CASE WHEN n = 0 THEN 0 WHEN target >= 3 * n THEN 3 ELSE least(3, coalesce(level, 3) * w) END::DOUBLE AS copies
  FROM around a LEFT JOIN levels l ON a.source IS NOT DISTINCT FROM l.source),
parts AS (SELECT *, floor(copies) AS whole, copies - floor(copies) AS part, target - sum(floor(copies) * s) OVER (PARTITION BY source) AS rest FROM copied),
ranked AS (
  SELECT d.*, p.n, p.target, p.whole, p.rest, p.part, d.u / (1 - d.u) * ((1 - p.part) / CASE WHEN p.part > 0 THEN p.part ELSE 1 END) AS q0
  FROM docs d JOIN parts p ON d.source IS NOT DISTINCT FROM p.source AND d.w = p.w),
runs AS (
  SELECT *, coalesce(sum(size) OVER (PARTITION BY source, part > 0 ORDER BY q0 / (1 + q0), doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS earlier FROM ranked)
SELECT doc_id, size, n AS source_size, target,
       (least(whole + CASE WHEN part > 0 AND rest > 0 AND earlier + size / 2.0::DOUBLE <= rest THEN 1 ELSE 0 END, 3) * size)::BIGINT AS taken
FROM runs"""
