"""Quality rules with adaptive thresholds from mergeable quantile sketches, in DataFrame functions only.

A sketch is a histogram of fixed integer bins (per mille of a ratio, tenths of a character of a mean length):
counts of two sketches add up, a bin's place is exact to one bin, and its size has a fixed bound. A threshold
comes from upper quantiles of the sketch of a document's language and source, drawn towards that of the language, and
that towards the one of all documents, the more so the fewer documents the finer sketch has.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WHITE, kept, ready

MIN_WORDS, MOST_REPEATED = 50, 50
SYMBOLS = "#*$%&|<>"
#: Measure: (numerator, denominator, factor, upper quantile, inner quantile, spreads, tolerance in bins).
#: The largest bin that passes is upper + spreads * (upper - inner) + tolerance.
MEASURES = {
    "symbols": ("n_symbols", "word_chars", 1000, 0.9, 0.5, 1, 20),
    "dup_lines": ("n_dup_lines", "n_lines", 1000, 0.98, 0.75, 1, 150),
    "repeats": ("n_repeat_words", "n_words", 1000, 0.95, 0.5, 2, 150),
    "word_length": ("word_chars", "n_words", 10, 0.9, 0.5, 2, 5),
}
#: Largest bin; what lies beyond counts there.
TOP_BIN = 10_000
#: Documents of the coarser sketch that a threshold is drawn towards: half the weight where the finer one has as many.
POOLED = 50
#: Groups up to which the thresholds are broadcast (under 100 bytes each); beyond, a salted join.
BROADCAST_GROUPS, SALTS = 20_000, 32
COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines"]


def _bound(value: Column, body) -> Column:
    """`body` of `value`, which is worked out once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def repeat_words(words: Column) -> Column:
    """Words that lie in a window of three words that the text has twice or more."""

    def covered(places: Column) -> Column:
        zero = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
        total = F.aggregate(
            F.sort_array(places),
            zero,
            lambda a, p: F.struct((a["n"] + p + 3 - F.greatest(a["end"], p)).alias("n"), (p + 3).alias("end")),
        )
        return total["n"].cast("long")

    def repeated(windows: Column) -> Column:
        n = F.size(windows)
        same = lambda x, j: F.get(windows, j)["h"] == x["h"]
        marked = F.transform(windows, lambda x, i: F.when(F.coalesce(same(x, i - 1), F.lit(False)) | F.coalesce(same(x, i + 1), F.lit(False)), x["p"]))
        return F.when(n > 1, covered(F.filter(marked, lambda p: p.isNotNull())))

    def from_hashes(hashes: Column) -> Column:
        placed = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("p"))))
        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0).cast("long")).otherwise(_bound(placed, repeated))

    windows = F.transform(F.slice(words, 1, F.greatest(F.size(words) - 2, F.lit(0))), lambda w, i: F.xxhash64(w, F.get(words, i + 1), F.get(words, i + 2)))
    return F.coalesce(_bound(windows, from_hashes), F.lit(0).cast("long"))


def measure(docs: DataFrame) -> DataFrame:
    """`docs` with `_words` counts COUNTS, `base_failed`, and a bin for each measure (`bin_<name>`).

    A null text counts as empty: all counts 0, base_failed. Columns of `docs` with such names are replaced.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    bare = F.translate(text, WHITE, "")
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.translate(x, WHITE, "") != "")
    out = docs.withColumns({"_words": F.filter(F.split(text, r"[\x20\x09-\x0D]+", -1), lambda x: x != ""), "_lines": lines})
    length = lambda c: F.length(c).cast("long")
    out = out.withColumns(
        {
            "n_words": F.size("_words").cast("long"),
            "word_chars": length(bare),
            "n_symbols": length(bare) - length(F.translate(bare, SYMBOLS, "")),
            "n_lines": F.size("_lines").cast("long"),
            "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"),
            "n_repeat_words": repeat_words(F.col("_words")),
        }
    ).drop("_words", "_lines")
    out = out.withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words")))
    bins = {f"bin_{k}": F.least(F.expr(f"coalesce(({factor} * {num}) div nullif({den}, 0), 0)"), F.lit(TOP_BIN).cast("long")) for k, (num, den, factor, *_) in MEASURES.items()}
    return out.withColumns(bins)


def sketches(measured: DataFrame) -> DataFrame:
    """lang, source, measure, bin, n: the sketch of each language and source, over documents that pass the base rules."""
    pairs = F.explode(F.array(*[F.struct(F.lit(k).alias("measure"), F.col(f"bin_{k}").alias("bin")) for k in MEASURES]))
    rows = measured.filter(~F.col("base_failed")).select("lang", "source", pairs.alias("x"))
    return rows.groupBy("lang", "source", F.col("x.measure").alias("measure"), F.col("x.bin").alias("bin")).agg(F.count("*").alias("n"))


def thresholds(sketch: DataFrame) -> DataFrame:
    """The largest bin that passes, a column for each measure (`top_<name>`), for each lang and source of the sketch.

    Tops of the pair are averaged with those of the language by weight (documents of the pair, POOLED), these with
    those of all documents in the same way, so there is no jump at any size. Sketches of a language and of all
    documents are sums of the finer ones.
    """
    values = F.array_sort(F.collect_list(F.struct("bin", "n")))

    def quantile(share: Column) -> Column:
        goal = F.ceil(F.col("total") * share)
        found = F.aggregate(
            "hist",
            F.struct(F.lit(0).cast("long").alias("seen"), F.lit(-1).cast("long").alias("bin")),
            lambda a, x: F.struct((a["seen"] + x["n"]).alias("seen"), F.when((a["bin"] < 0) & (a["seen"] + x["n"] >= goal), x["bin"]).otherwise(a["bin"]).alias("bin")),
        )
        return found["bin"]

    def of(i: int) -> Column:
        """Parameter i of a row's measure."""
        return F.element_at(F.create_map(*[F.lit(x) for k, v in MEASURES.items() for x in (k, v[i])]), F.col("measure"))

    def level(*keys: str) -> DataFrame:
        merged = sketch.groupBy(*keys, "measure", "bin").agg(F.sum("n").alias("n"))
        q = merged.groupBy(*keys, "measure").agg(values.alias("hist"), F.sum("n").alias("total"))
        q = q.select(*keys, "measure", "total", quantile(of(3)).alias("upper"), quantile(of(4)).alias("inner"))
        top = F.col("upper") + of(5) * (F.col("upper") - F.col("inner")) + of(6)
        return q.withColumn("top", top).groupBy(*keys).agg(F.max("total").alias("total"), *[F.max(F.when(F.col("measure") == k, F.col("top"))).alias(f"top_{k}") for k in MEASURES])

    overall = level().first()
    pair, lang = level("lang", "source").alias("p"), level("lang").alias("l")
    joined = pair.join(lang, F.col("p.lang").eqNullSafe(F.col("l.lang")), "left")

    def pooled(k: str) -> Column:
        up = F.lit(overall[f"top_{k}"]).cast("long")
        wide = F.floor((F.col("l.total") * F.col(f"l.top_{k}") + POOLED * up) / (F.col("l.total") + POOLED))
        return F.floor((F.col("p.total") * F.col(f"p.top_{k}") + POOLED * wide) / (F.col("p.total") + POOLED)).cast("long").alias(f"top_{k}")

    return joined.select(F.col("p.lang").alias("t_lang"), F.col("p.source").alias("t_source"), *[pooled(k) for k in MEASURES])


def verdict(measured: DataFrame, tops: DataFrame) -> DataFrame:
    """`measured` with `kept`. Few thresholds are broadcast after a count; many are joined with salted keys."""
    if tops.limit(BROADCAST_GROUPS + 1).count() <= BROADCAST_GROUPS:
        joined = measured.join(F.broadcast(tops), F.col("lang").eqNullSafe(F.col("t_lang")) & F.col("source").eqNullSafe(F.col("t_source")), "left")
    else:
        salted = tops.withColumn("t_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        left = measured.withColumn("_salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int"))
        joined = left.join(salted, F.col("lang").eqNullSafe(F.col("t_lang")) & F.col("source").eqNullSafe(F.col("t_source")) & (F.col("_salt") == F.col("t_salt")), "left").drop("_salt", "t_salt")
    within = F.lit(True)
    for k in MEASURES:
        within = within & (F.col(f"bin_{k}") <= F.coalesce(F.col(f"top_{k}"), F.lit(TOP_BIN).cast("long")))
    return joined.withColumn("kept", ~F.col("base_failed") & within)


def judge(docs: DataFrame) -> DataFrame:
    """Counts and verdict for every document: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept.

    One row per input row, repeated rows and null ids included. Null text: all 0, base_failed, not kept. A null
    language or source is a group of its own. Other columns are ignored; an empty table gives no rows.
    """
    ready(docs.sparkSession)
    measured = kept(measure(docs.select("doc_id", "text", "lang", "source")).drop("text"))
    out = verdict(measured, thresholds(sketches(measured)))
    return out.select(F.col("doc_id").cast("long").alias("doc_id"), *COUNTS[:5], "base_failed", "kept")


def keep_good(docs: DataFrame) -> DataFrame:
    """The documents that `judge` keeps, with their own columns."""
    ready(docs.sparkSession)
    names = docs.columns
    plain = docs.toDF(*[f"c{i}" for i in range(len(names))])  # so that no column's name clashes
    at = {x: f"c{i}" for i, x in enumerate(names)}
    named = plain.withColumns({x: F.col(at[x]) for x in ("doc_id", "text", "lang", "source")})
    # counted in two scans rather than written with the texts; a filter on a row number can't be pushed below the
    # counts, nor can those above it, which would work them out again and again
    measured = measure(named).drop("text").withColumn("_row", F.monotonically_increasing_id()).filter("_row >= 0")
    out = verdict(measured, thresholds(kept(sketches(measured))))
    return out.filter("kept").select(*[F.col(f"c{i}").alias(x) for i, x in enumerate(names)])


_HIST = "".join(
    f"SELECT lang, source, '{k}' AS measure, least(coalesce(({factor} * {num}) // nullif({den}, 0), 0), {TOP_BIN}) AS bin FROM counted WHERE NOT base_failed" + ("" if i == len(MEASURES) - 1 else " UNION ALL ")
    for i, (k, (num, den, factor, *_)) in enumerate(MEASURES.items())
)


def _sql_level(keys: list[str]) -> str:
    g = "".join(f"{k}, " for k in keys)
    part = f"PARTITION BY {g}measure"
    tops = ", ".join(f"max(CASE WHEN measure = '{k}' THEN upper + {spreads} * (upper - inner_) + {tol} END) AS top_{k}" for k, (_, _, _, _, _, spreads, tol) in MEASURES.items())
    at = lambda i: "CASE measure " + " ".join(f"WHEN '{k}' THEN {v[i]}::DOUBLE" for k, v in MEASURES.items()) + " END"
    return f"""SELECT {g}max(total) AS total, {tops} FROM (
      SELECT {g}measure, max(total) AS total, min(CASE WHEN seen >= ceil(total * {at(3)}) THEN bin END) AS upper, min(CASE WHEN seen >= ceil(total * {at(4)}) THEN bin END) AS inner_
      FROM (SELECT {g}measure, bin, sum(n) OVER ({part} ORDER BY bin) AS seen, sum(n) OVER ({part}) AS total FROM (SELECT {g}measure, bin, count(*) AS n FROM hist GROUP BY {g}measure, bin))
      GROUP BY {g}measure) {"GROUP BY " + ", ".join(keys) if keys else ""}"""


def oracle(table: str = "documents", ending: str | None = None) -> str:
    """SQL for `judge` over a table or view."""
    wide = lambda k: f"((l.total * l.top_{k} + {POOLED} * a.top_{k}) // (l.total + {POOLED}))"
    top = lambda k: f"((p.total * p.top_{k} + {POOLED} * {wide(k)}) // (p.total + {POOLED}))"
    tops = " AND ".join(f"least(coalesce(({factor} * {num}) // nullif({den}, 0), 0), {TOP_BIN}) <= coalesce({top(k)}, {TOP_BIN})" for k, (num, den, factor, *_) in MEASURES.items())
    return rf"""WITH RECURSIVE src AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text, lang, source FROM {table}),
    worded AS (SELECT *, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS words, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM src),
    grams AS (SELECT rid, unnest(range(1, greatest(len(words) - 1, 1))) AS p, words FROM worded WHERE len(words) > 2),
    named AS (SELECT rid, p, concat_ws(' ', words[p], words[p + 1], words[p + 2]) AS gram FROM grams),
    often AS (SELECT rid, p FROM (SELECT rid, p, count(*) OVER (PARTITION BY rid, gram) AS c FROM named) WHERE c > 1),
    cover AS (SELECT rid, count(DISTINCT q) AS n FROM (SELECT rid, unnest([p, p + 1, p + 2]) AS q FROM often) GROUP BY rid),
    first_counts AS (SELECT worded.*, CAST(len(words) AS BIGINT) AS n_words, CAST(length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g')) AS BIGINT) AS word_chars,
      CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols, CAST(len(lines) AS BIGINT) AS n_lines,
      CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, CAST(coalesce(cover.n, 0) AS BIGINT) AS n_repeat_words FROM worded LEFT JOIN cover USING (rid)),
    counted AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MOST_REPEATED} * n_words AS base_failed FROM first_counts),
    hist AS ({_HIST}),
    pair_level AS ({_sql_level(["lang", "source"])}), lang_level AS ({_sql_level(["lang"])}), all_level AS ({_sql_level([])}),
    judged AS (SELECT c.rid, c.doc_id, c.n_words, c.word_chars, c.n_symbols, c.n_dup_lines, c.n_repeat_words, c.base_failed, NOT c.base_failed AND {tops} AS kept
      FROM counted c LEFT JOIN pair_level p ON c.lang IS NOT DISTINCT FROM p.lang AND c.source IS NOT DISTINCT FROM p.source LEFT JOIN lang_level l ON c.lang IS NOT DISTINCT FROM l.lang CROSS JOIN all_level a)
    {ending or "SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept FROM judged"}"""
