"""Quality rules whose limits are learned from the corpus.

Every document gets integer measures.  Each measure is counted on a grid of
numbers with three significant digits, per language and source; such a grid is a
quantile sketch that merges by adding counts, gives the same result in any order,
and grows with the logarithm of the largest value only.  A limit lies ``SPREAD``
steps beyond the upper (or lower) decile; a step is the distance of that decile
from the median or, where a measure hardly varies, what one more event makes in
a document of median size, which the sketch tells, too.  A tail that thins out
from median to decile as most do would leave about one document in a billion
beyond it.  A group with too few documents borrows the merged sketch of its
language, and after that the one of the corpus.  The limits are joined back to
the documents.  Everything is DataFrame expressions.

Cases: null and empty texts count as no words (they fail the base rule); null
language or source is a group of its own; repeated rows each count and each
get the same verdict; an empty table gives an empty result; extra columns pass
through ``filter_documents`` and never clash, as the measures have a prefix.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import SPACE_CLASS, WORD, settle, small, table, tag

MIN_SUPPORT = 100
MIN_WORDS = 50
SPREAD = 12
# Measure -> (count, count that it is a share of, units of a whole, smallest event, is there a lower limit).
MEASURES = {
    "symbols": ("_m_symbols", "_m_chars", 1000, 1, False),
    "shouts": ("_m_shouts", "_m_words", 1000, 1, False),
    "capitals": ("_m_capitals", "_m_chars", 1000, 1, False),
    "dup_lines": ("_m_dup_lines", "_m_lines", 1000, 1, False),
    "repeats": ("_m_repeat", "_m_words", 1000, 6, False),  # three words, found twice
    "word_length": ("_m_chars", "_m_words", 10, 1, True),
}
SIZES = ("_m_chars", "_m_words", "_m_lines")


def _pairs_next(a: Column, f) -> Column:
    """zip every element with its successor (null after the last)."""
    return F.zip_with(a, F.slice(a, F.lit(2), F.greatest(F.size(a), F.lit(1))), f)


def with_measures(docs: DataFrame) -> DataFrame:
    """Adds ``_m`` columns with counts; ``docs`` needs doc_id, text, lang and source."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    df = docs.withColumn("_words", F.regexp_extract_all(text, F.lit(f"({WORD})"), F.lit(1)))
    df = df.withColumn(
        "_grams",
        F.when(
            F.size("_words") >= 4,
            F.transform(
                F.sequence(F.lit(1), F.size("_words") - 2),
                lambda i: F.xxhash64(F.element_at("_words", i), F.element_at("_words", i + 1), F.element_at("_words", i + 2)),
            ),
        ).otherwise(F.array().cast("array<bigint>")),
    )
    # Only texts in which some window comes twice pay for the sort.
    df = df.withColumn(
        "_sorted",
        F.when(
            F.size(F.array_distinct("_grams")) < F.size("_grams"),
            F.array_sort(F.transform("_grams", lambda h, i: F.struct(h.alias("h"), i.alias("i")))),
        ).otherwise(F.array().cast("array<struct<h:bigint,i:int>>")),
    )
    df = df.withColumn(
        "_places",
        F.sort_array(
            F.array_distinct(
                F.flatten(
                    F.array_compact(
                        _pairs_next(F.col("_sorted"), lambda a, b: F.when(a["h"] == b["h"], F.array(a["i"], b["i"])))
                    )
                )
            )
        ),
    )
    df = df.withColumn(
        "_m_repeat",
        F.aggregate(
            _pairs_next(F.col("_places"), lambda a, b: F.least(F.lit(3), F.coalesce(b - a, F.lit(3))).cast("bigint")),
            F.lit(0).cast("bigint"),
            lambda s, x: s + x,
        ),
    )
    lines = F.filter(F.split(text, "\n"), lambda x: F.length(F.regexp_replace(x, f"{SPACE_CLASS}+", "")) > 0)
    df = df.withColumn("_lines", lines)
    return df.select(
        *docs.columns,
        F.size("_words").cast("bigint").alias("_m_words"),
        F.length(F.array_join("_words", "")).cast("bigint").alias("_m_chars"),
        F.regexp_count(text, F.lit(r"[#*$%&|<>]")).cast("bigint").alias("_m_symbols"),
        F.regexp_count(text, F.lit("!")).cast("bigint").alias("_m_shouts"),
        F.regexp_count(text, F.lit("[A-Z]")).cast("bigint").alias("_m_capitals"),
        F.size("_lines").cast("bigint").alias("_m_lines"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("bigint").alias("_m_dup_lines"),
        F.col("_m_repeat"),
    )


def _grid(value: Column) -> Column:
    """Three significant digits."""
    out = value
    for digits in range(4, 15):
        out = F.when(value >= 10 ** (digits - 1), value - value % 10 ** (digits - 3)).otherwise(out)
    return out


def _cell(name: str) -> Column:
    if name in SIZES:
        return _grid(F.col(name))
    num, den, scale, _, _ = MEASURES[name]
    return _grid(F.floor((F.col(num) * scale) / F.greatest(F.col(den), F.lit(1))))


def base_failed() -> Column:
    return (F.col("_m_words") < MIN_WORDS) | (100 * F.col("_m_repeat") > 50 * F.col("_m_words"))


def sketch(measured: DataFrame, *keys: str) -> DataFrame:
    """Grid counts per key and measure, of the documents that pass the base rule."""
    cells = F.explode(F.array(*[F.struct(F.lit(m).alias("measure"), _cell(m).alias("cell")) for m in (*MEASURES, *SIZES)]))
    return (
        measured.filter(~base_failed())
        .select(*keys, cells.alias("c"))
        .groupBy(*keys, F.col("c.measure").alias("measure"), F.col("c.cell").alias("cell"))
        .agg(F.count(F.lit(1)).alias("n"))
    )


def merge(sketches: DataFrame, *keys: str) -> DataFrame:
    """A coarser sketch: counts add up."""
    return sketches.groupBy(*keys, "measure", "cell").agg(F.sum("n").alias("n"))


def fences(sketches: DataFrame, *keys: str) -> DataFrame:
    """One row per key: number of documents, and for each measure its limits."""
    w = W.partitionBy(*keys, "measure").orderBy("cell")
    run = sketches.withColumn("upto", F.sum("n").over(w)).withColumn("total", F.sum("n").over(W.partitionBy(*keys, "measure")))
    at = {"low": 1, "mid": 5, "high": 9}  # tenths
    tenths = [F.min(F.when(F.col("upto") * 10 >= F.col("total") * k, F.col("cell"))).alias(name) for name, k in at.items()]
    per = run.groupBy(*keys, "measure").agg(*tenths, F.max("total").alias("total"))
    got = [F.max(F.when(F.col("measure") == m, F.col(q))).alias(f"{q}_{m}") for m in (*MEASURES, *SIZES) for q in at]
    row = per.groupBy(*keys).agg(F.max("total").alias("support"), *got)
    out = []
    for m, (_, den, scale, event, lower) in MEASURES.items():
        size = F.greatest(F.col(f"mid_{den}"), F.lit(1))
        step = F.ceil(F.lit(scale * event) / size)
        out.append((F.col(f"high_{m}") + SPREAD * F.greatest(F.col(f"high_{m}") - F.col(f"mid_{m}"), step)).alias(f"hi_{m}"))
        if lower:
            out.append((F.col(f"low_{m}") - SPREAD * F.greatest(F.col(f"mid_{m}") - F.col(f"low_{m}"), step)).alias(f"lo_{m}"))
    return row.select(*keys, "support", *out)


def thresholds(measured: DataFrame) -> DataFrame:
    """Limits per (language, source), each from the narrowest group with support."""
    own = settle(sketch(measured.withColumns({"_lang": tag("lang"), "_source": tag("source")}), "_lang", "_source"))
    by_lang = merge(own, "_lang")
    whole = merge(own.withColumn("_all", F.lit(1)), "_all")
    limits = [c for m, (*_, lower) in MEASURES.items() for c in ([f"hi_{m}", f"lo_{m}"] if lower else [f"hi_{m}"])]

    def named(df, mark):
        return df.select(*[c for c in df.columns if c[0] == "_"], *[F.col(c).alias(f"{mark}_{c}") for c in ["support", *limits]])

    a = named(fences(own, "_lang", "_source"), "a")
    b = named(fences(by_lang, "_lang"), "b")
    c = named(fences(whole, "_all"), "c")
    joined = a.join(b, "_lang").withColumn("_all", F.lit(1)).join(c, "_all")
    pick = lambda x: (
        F.when(F.col("a_support") >= MIN_SUPPORT, F.col(f"a_{x}"))
        .when(F.col("b_support") >= MIN_SUPPORT, F.col(f"b_{x}"))
        .otherwise(F.col(f"c_{x}"))
        .alias(x)
    )
    return joined.select("_lang", "_source", *[pick(x) for x in limits])


def judge(measured: DataFrame, limits: DataFrame) -> DataFrame:
    """Adds ``base_failed`` and ``kept`` as ``_base_failed`` and ``_kept``.

    Documents of a group without limits (all of it failed the base rule) are
    rejected by the base rule anyway.
    """
    ok = F.lit(True)
    for m, (*_, lower) in MEASURES.items():
        ok = ok & (_cell(m) <= F.col(f"hi_{m}"))
        if lower:
            ok = ok & (_cell(m) >= F.col(f"lo_{m}"))
    drop = [c for c in limits.columns]
    return (
        measured.withColumns({"_lang": tag("lang"), "_source": tag("source")})
        .join(small(settle(limits)), ["_lang", "_source"], "left")
        .withColumn("_base_failed", base_failed())
        .withColumn("_kept", ~F.col("_base_failed") & F.coalesce(ok, F.lit(False)))
        .drop(*drop)
    )


def filter_documents(docs: DataFrame) -> DataFrame:
    """The documents that the rules keep, with the columns they came with.

    Verdicts are computed once and joined back by id, text, language and
    source, so that a filter never drags the measures' expressions along.
    """
    mark = F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")), tag("lang"), tag("source"))
    slim = docs.select("doc_id", "text", "lang", "source").withColumn("_mark", mark)
    measured = settle(with_measures(slim).drop("text"))
    kept = judge(measured, thresholds(measured)).filter("_kept").select(F.col("doc_id").alias("_id"), "_mark").distinct()
    return docs.join(kept, docs["doc_id"].eqNullSafe(kept["_id"]) & (mark == kept["_mark"]), "left_semi")


def op5_adaptive_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    measured = settle(with_measures(docs).drop("text"))
    return judge(measured, thresholds(measured)).select(
        "doc_id",
        F.col("_m_words").alias("n_words"),
        F.col("_m_chars").alias("word_chars"),
        F.col("_m_symbols").alias("n_symbols"),
        F.col("_m_dup_lines").alias("n_dup_lines"),
        F.col("_m_repeat").alias("n_repeat_words"),
        F.col("_base_failed").alias("base_failed"),
        F.col("_kept").alias("kept"),
    )


def _oracle() -> str:
    names = {"_m_symbols": "n_symbols", "_m_chars": "word_chars", "_m_shouts": "n_shouts", "_m_words": "n_words", "_m_capitals": "n_capitals"}
    names |= {"_m_dup_lines": "n_dup_lines", "_m_lines": "n_lines", "_m_repeat": "n_repeat_words"}
    grid = lambda x: "CASE " + " ".join(f"WHEN {x} >= {10 ** (k - 1)} THEN {x} - {x} % {10 ** (k - 3)}" for k in range(14, 3, -1)) + f" ELSE {x} END"
    cells = {m: grid(f"({names[num]} * {scale} // greatest({names[den]}, 1))") for m, (num, den, scale, _, _) in MEASURES.items()}
    unions = " UNION ALL ".join(
        f"SELECT lang, source, '{m}' AS measure, ({c})::BIGINT AS cell, 1 AS n FROM base WHERE NOT base_failed" for m, c in (cells | {d: grid(names[d]) for d in SIZES}).items()
    )
    tests = []
    for m, (*_, lower) in MEASURES.items():
        pick = lambda side, m=m: (
            f"coalesce((SELECT {side} FROM f1 WHERE f1.lang IS NOT DISTINCT FROM b.lang AND f1.source IS NOT DISTINCT FROM b.source AND f1.measure = '{m}' AND total >= {MIN_SUPPORT}), "
            f"(SELECT {side} FROM f2 WHERE f2.lang IS NOT DISTINCT FROM b.lang AND f2.measure = '{m}' AND total >= {MIN_SUPPORT}), "
            f"(SELECT {side} FROM f3 WHERE f3.measure = '{m}'))"
        )
        tests.append(f"({cells[m]}) <= {pick('hi')}")
        if lower:
            tests.append(f"({cells[m]}) >= {pick('lo')}")
    steps = ", ".join(f"('{m}', '{den}', {scale * event})" for m, (_, den, scale, event, _) in MEASURES.items())

    def fence(name, keys, source):
        by = ", ".join([*keys, "measure"])
        same = "".join(f" AND s.{k} IS NOT DISTINCT FROM q.{k}" for k in keys)
        tenths = ", ".join(f"min(CASE WHEN upto * 10 >= total * {k} THEN cell END) AS q{k}" for k in (1, 5, 9))
        return f"""q_{name} AS (SELECT {by}, max(total) AS total, {tenths}
        FROM (SELECT {by}, cell, sum(n) OVER (PARTITION BY {by} ORDER BY cell) AS upto, sum(n) OVER (PARTITION BY {by}) AS total
              FROM (SELECT {by}, cell, sum(n) AS n FROM cells GROUP BY ALL)) GROUP BY {by}),
{name} AS (SELECT {"".join(f"q.{k}, " for k in keys)}q.measure, q.total, q.q9 + {SPREAD} * greatest(q.q9 - q.q5, (unit + greatest(s.q5, 1) - 1) // greatest(s.q5, 1)) AS hi,
  q.q1 - {SPREAD} * greatest(q.q5 - q.q1, (unit + greatest(s.q5, 1) - 1) // greatest(s.q5, 1)) AS lo
  FROM q_{name} q JOIN (VALUES {steps}) t(measure, den, unit) ON q.measure = t.measure JOIN q_{name} s ON s.measure = t.den{same})"""

    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS text, lang, source FROM documents),
w AS (SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS i FROM (SELECT doc_id, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') AS ws FROM d)),
g AS (SELECT doc_id, i, word, lead(word) OVER o AS w2, lead(word, 2) OVER o AS w3 FROM w WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
c AS (SELECT doc_id, i, w3 IS NOT NULL AND count(*) OVER (PARTITION BY doc_id, word, w2, w3) > 1 AS twice FROM g),
r AS (SELECT doc_id, sum(hit)::BIGINT AS n FROM (SELECT doc_id, max(twice::INT) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS hit FROM c) GROUP BY doc_id),
m AS (SELECT d.doc_id, lang, source, len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+'))::BIGINT AS n_words,
  length(regexp_replace(text, '[\\x20\\x09-\\x0D]+', '', 'g'))::BIGINT AS word_chars,
  length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, length(regexp_replace(text, '[^!]', '', 'g'))::BIGINT AS n_shouts,
  length(regexp_replace(text, '[^A-Z]', '', 'g'))::BIGINT AS n_capitals,
  list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls, coalesce(r.n, 0) AS n_repeat_words
  FROM d LEFT JOIN r USING (doc_id)),
base AS (SELECT *, len(ls)::BIGINT AS n_lines, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
  n_words < {MIN_WORDS} OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM m),
cells AS ({unions}),
{fence('f1', ['lang', 'source'], 'cells')},
{fence('f2', ['lang'], 'cells')},
{fence('f3', [], 'cells')}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND coalesce({' AND '.join(tests)}, false) AS kept FROM base b"""


QUERIES = {"op5_adaptive_rules": op5_adaptive_rules}
ORACLES = {"op5_adaptive_rules": _oracle()}
