"""Quality rules: a table of thresholds compiled into one projection, without user functions.

Counts are taken over whole texts. Words are runs of characters other than space and U+0009 to
U+000D. A null text counts as no words and fails; an empty table gives an empty result; other
columns of the input are carried only when asked for, and may have any name (names that begin with ``__q_`` are ours). Rows
are judged one by one, so repeated rows get equal verdicts; a very long text is judged as a whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SPACE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"
SYMBOLS = "[#*$%&|<>]"
WINDOW = 5
# Frequent function words of the languages in the corpus.
STOP_WORDS = (
    "the be to of and that have with in is it for on a by at are this from as or an was "
    "de la le et les des en un une du que pour dans qui sur au est il el los las y del se por con una su para "
    "der die und das den von zu mit sich dem ein eine als auf für ist im nicht es auch"
).split()

# name, measure, smallest, largest allowed value, words from which the rule applies.
# Thresholds of the verdict.
RULES = (
    ("length", "n_words", 10, 1_000_000_000, 0),
    ("repeat", "repeat_ratio", 0.0, 0.2, 0),
    ("word_length", "mean_word", 2.0, 25.0, 0),
    ("symbol", "symbol_ratio", 0.0, 0.2, 0),
    ("line", "dup_line_ratio", 0.0, 0.5, 0),
    ("stop_word", "stop_ratio", 0.005, 1.0, 200),
)


def let(value: Column, body) -> Column:
    """``body`` of ``value``, evaluated once per row."""
    return F.transform(F.array(value), body)[0]


def _repeated(words: Column) -> Column:
    """Words inside windows of five that occur twice or more in the text."""
    n = F.size(words)

    def counted(w: Column) -> Column:
        window = lambda i: F.concat_ws(" ", *[w[i + k] for k in range(WINDOW)])
        starts = F.sequence(F.lit(0), F.size(w) - WINDOW)
        hashed = F.transform(starts, lambda i: F.xxhash64(*[w[i + k] for k in range(WINDOW)]))

        def covered(s: Column) -> Column:  # s: windows with their positions, sorted
            twice = F.filter(
                F.sequence(F.lit(0), F.size(s) - 1),
                lambda k: ((k > 0) & (s[F.greatest(k - 1, F.lit(0))]["t"] == s[k]["t"]))
                | ((k < F.size(s) - 1) & (s[F.least(k + 1, F.size(s) - 1)]["t"] == s[k]["t"])),
            )
            at = F.sort_array(F.transform(twice, lambda k: s[k]["i"]))
            return let(
                at,
                lambda p: F.aggregate(
                    F.sequence(F.lit(0), F.greatest(F.size(p) - 1, F.lit(0))),
                    F.lit(0).cast("long"),
                    lambda acc, k: acc
                    + F.when(F.size(p) == 0, 0)
                    .when(k == F.size(p) - 1, WINDOW)
                    .otherwise(F.least(F.lit(WINDOW), p[F.least(k + 1, F.size(p) - 1)] - p[k])),
                ),
            )

        exact = let(
            F.array_sort(F.transform(starts, lambda i: F.struct(window(i).alias("t"), i.alias("i")))), covered
        )
        # distinct hashes prove distinct windows; only texts with equal hashes are sorted
        return let(hashed, lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0).cast("long")).otherwise(exact))

    return F.when(n < WINDOW, F.lit(0).cast("long")).otherwise(counted(words))


def measures(text: Column) -> dict[str, Column]:
    """Counts of one text; each is a column expression."""
    body = F.coalesce(text, F.lit(""))
    words = F.regexp_extract_all(body, F.lit(WORD), F.lit(0))
    lines = F.filter(F.split(body, "\n", -1), lambda x: x.rlike(WORD))
    stop = F.array(*[F.lit(x) for x in sorted(set(STOP_WORDS))])
    return {
        "word_chars": F.length(F.regexp_replace(body, SPACE, "")).cast("long"),
        "n_symbols": F.regexp_count(body, F.lit(SYMBOLS)).cast("long"),
        "_lines": let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), F.size(F.array_distinct(x)).cast("long").alias("d"))),
        "_words": let(
            words,
            lambda w: F.struct(
                F.size(w).cast("long").alias("n"),
                _repeated(w).alias("r"),
                F.size(F.filter(w, lambda x: F.lower(x).isin(*sorted(set(STOP_WORDS))))).cast("long").alias("s"),
            ),
        ),
    }


def verdict(measured: dict[str, Column], rules=RULES) -> Column:
    """The table of rules as one Boolean expression over the measures, by name."""
    out = F.lit(True)
    for _, what, low, high, since in rules:
        out = out & ((measured["n_words"] < since) | measured[what].between(low, high))
    return out


def _judged(docs: DataFrame, text: str, rules) -> tuple[DataFrame, dict[str, Column]]:
    """``docs`` with its counts under names of our own, and every measure as an expression over them."""
    m = measures(F.col(f"`{text}`"))
    one = docs.select("*", *[c.alias(f"__q_{k}") for k, c in m.items()])
    n, r = F.col("__q__words")["n"], F.col("__q__words")["r"]
    per = lambda a, b: F.when(b > 0, a / b).otherwise(0.0)
    out = {
        "n_words": n, "word_chars": F.col("__q_word_chars"), "n_symbols": F.col("__q_n_symbols"), "n_dup_lines": F.col("__q__lines")["n"] - F.col("__q__lines")["d"],
        "n_repeat_words": r, "repeat_ratio": per(r, n), "mean_word": per(F.col("__q_word_chars"), n), "symbol_ratio": per(F.col("__q_n_symbols"), n),
        "dup_line_ratio": per(F.col("__q__lines")["n"] - F.col("__q__lines")["d"], F.col("__q__lines")["n"]), "stop_ratio": per(F.col("__q__words")["s"], n),
        "base_failed": (n < 10) | (100 * r > 20 * n),
    }
    return one, out | {"kept": ~out["base_failed"] & verdict(out, rules)}


def judge(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",), rules=RULES) -> DataFrame:
    """Columns ``keep`` of every row with counts, ratios, ``base_failed`` and ``kept``.

    A kept column with the name of a measure gives way to the measure; ``accepted`` keeps all columns as they are.
    """
    one, out = _judged(docs, text, rules)
    return one.select(*[F.col(f"`{k}`") for k in keep if k not in out], *[c.alias(k) for k, c in out.items()])


def accepted(docs: DataFrame, text: str = "text", rules=RULES) -> DataFrame:
    """Rows of ``docs`` that the rules keep, with its own columns, whatever their names."""
    one, out = _judged(docs, text, rules)
    return one.where(out["kept"]).select(*[F.col(f"`{c}`") for c in docs.columns])


def quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return judge(docs).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"
    )


_IN = ", ".join(f"'{x}'" for x in sorted(set(STOP_WORDS)))
_RULES_SQL = " AND ".join(f"(n_words < {since} OR {what} BETWEEN {low} AND {high})" for _, what, low, high, since in RULES)
_W = r"[^\x20\x09-\x0D]+"
BODY_SQL = rf"""
d AS (SELECT row_number() OVER () AS rid, * FROM (SELECT * REPLACE (coalesce(text, '') AS text), text IS NULL AS was_null FROM {{table}})),
w AS (SELECT rid, text, regexp_extract_all(text, '{_W}') AS ws,
             list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '{_W}')) AS ls FROM d),
win AS (SELECT rid, i, array_to_string(ws[i:i+4], ' ') AS t FROM (SELECT rid, ws, unnest(range(1, len(ws) - 3)) AS i FROM w WHERE len(ws) >= 5)),
dup AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, t) AS c FROM win) WHERE c >= 2),
cov AS (SELECT rid, sum(least(5, coalesce(nxt - i, 5)))::BIGINT AS r FROM (SELECT rid, i, lead(i) OVER (PARTITION BY rid ORDER BY i) AS nxt FROM dup) GROUP BY rid),
c AS (SELECT d.*, len(ws)::BIGINT AS n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT AS word_chars,
             (length(d.text) - length(regexp_replace(d.text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
             len(ls)::BIGINT AS n_lines, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
             coalesce(cov.r, 0)::BIGINT AS n_repeat_words,
             len(list_filter(ws, lambda x: lower(x) IN ({_IN})))::BIGINT AS n_stop
      FROM d JOIN w USING (rid) LEFT JOIN cov USING (rid)),
q AS (SELECT *, CASE WHEN n_words > 0 THEN n_repeat_words / n_words ELSE 0 END AS repeat_ratio,
             CASE WHEN n_words > 0 THEN word_chars / n_words ELSE 0 END AS mean_word,
             CASE WHEN n_words > 0 THEN n_symbols / n_words ELSE 0 END AS symbol_ratio,
             CASE WHEN n_lines > 0 THEN n_dup_lines / n_lines ELSE 0 END AS dup_line_ratio,
             CASE WHEN n_words > 0 THEN n_stop / n_words ELSE 0 END AS stop_ratio,
             (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed FROM c),
judged AS (SELECT *, NOT base_failed AND {_RULES_SQL} AS kept FROM q)"""
SQL = f"WITH {BODY_SQL.format(table='documents')} SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept FROM judged"
