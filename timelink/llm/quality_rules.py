"""Line-first quality rules, in DataFrame functions only.

Each line of a text is judged alone by punctuation, navigation and boilerplate rules; failing lines go; a document that
loses too large a share of its words goes too. Document statistics (repeated windows, doubled lines, symbols) are a base
check that comes first.

Defined results: null and empty texts have no words, so they fail the base check. Repeated rows are judged one by one.
Extra columns pass through ``judge``; a column named like an output is replaced. An empty table gives an empty table.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import let, read_table, words

NOT_SPACE = r"[^\x20\x09-\x0D]"
SYMBOLS = r"[#*$%&|<>]"
#: Phrases of page furniture and notices in English, German, French and Spanish, matched in lower-cased lines.
BOILERPLATE = (
    r"licensed under|all rights reserved|terms of (use|service)|privacy policy|cookie|javascript|lorem ipsum"
    r"|click here|sign up|subscribe|read more|copyright"
    r"|alle rechte vorbehalten|nutzungsbedingungen|datenschutzerkl|impressum|weiterlesen|hier klicken"
    r"|tous droits r|mentions l.gales|politique de confidentialit|conditions d.utilisation|cliquez ici|lire la suite"
    r"|todos los derechos|aviso legal|pol.tica de privacidad|t.rminos de uso|haga clic|leer m.s"
)


@dataclass(frozen=True)
class LineRules:
    min_words: int = 50
    max_repeat_percent: int = 50
    max_lost_percent: int = 50  # of the words, by removed lines
    open_line_words: int = 12  # a line of so many words has to have a sentence mark
    boilerplate_words: int = 30  # longer lines are prose that mentions such a phrase
    separators: int = 3  # of navigation and tables
    symbol_percent: int = 10  # of a line's characters
    shout_percent: int = 30  # of a line's words that end in doubled exclamation marks


def _packed_candidates(h: Column) -> Column:
    """Positions whose 40-bit hash prefix occurs twice: one sort of longs instead of a sort of structs.
    Texts of 2**24 windows or more take every position."""
    packed = F.sort_array(F.transform(h, lambda x, i: x.bitwiseAND(F.lit(~0xFFFFFF)).bitwiseOR(i.cast("long"))))

    def close(s):
        same = lambda p, q: F.coalesce(F.shiftright(p, 24) == F.shiftright(q, 24), F.lit(False))
        twice = F.filter(s, lambda p, k: same(p, F.get(s, k - 1)) | same(p, F.get(s, k + 1)))
        return F.transform(twice, lambda p: p.bitwiseAND(F.lit(0xFFFFFF)).cast("int"))

    return F.when(F.size(h) < 2**24, let(packed, close)).otherwise(F.transform(h, lambda _, i: i))


def repeat_words(w: Column) -> Column:
    """Words that lie in a window of three words which the text holds twice or more."""

    def covered(h):
        found = F.sort_array(F.transform(_packed_candidates(h), lambda i: F.struct(F.get(h, i).alias("h"), i.alias("i"))))

        def positions(s):
            same = lambda p, q: F.coalesce(p["h"] == q["h"], F.lit(False))
            twice = F.filter(s, lambda p, k: same(p, F.get(s, k - 1)) | same(p, F.get(s, k + 1)))
            return F.sort_array(F.transform(twice, lambda p: p["i"]))

        def union(at):
            step = F.transform(at, lambda p, k: F.least(F.lit(3), F.coalesce(F.get(at, k + 1) - p, F.lit(3))).cast("long"))
            return F.aggregate(step, F.lit(0).cast("long"), lambda a, x: a + x)

        return let(let(found, positions), union)

    def hashes(v):
        at = F.when(F.size(v) >= 3, F.sequence(F.lit(0), F.size(v) - 3)).otherwise(F.array().cast("array<int>"))
        return F.transform(at, lambda i: F.xxhash64(F.get(v, i), F.get(v, i + 1), F.get(v, i + 2)))

    return let(let(w, hashes), covered)


def line_words(line: Column) -> Column:
    return F.size(words(line))


def line_fails(line: Column, r: LineRules) -> Column:
    n = line_words(line)
    chars = F.length(line)
    navigation = F.length(line) - F.length(F.replace(line, F.lit("|"), F.lit(""))) >= r.separators
    symbols = F.regexp_count(line, F.lit(SYMBOLS)) * 100 > chars * r.symbol_percent
    shouting = F.regexp_count(line, F.lit("!!")) * 100 > n * r.shout_percent
    open_end = (n >= r.open_line_words) & ~line.rlike(r"[.!?:;…。！？]")
    furniture = (n <= r.boilerplate_words) & F.lower(line).rlike(BOILERPLATE)
    return navigation | symbols | shouting | open_end | furniture


def judge(docs: DataFrame, text: str = "text", rules: LineRules = LineRules()) -> DataFrame:
    """docs with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, n_lines_removed,
    n_words_removed, clean_text (the lines that pass) and kept. No shuffle: one pass over the texts."""
    t = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(t, "\n"), lambda x: x.rlike(NOT_SPACE))
    out = docs.withColumns({"_w": words(F.col(text)), "_lines": lines})
    out = out.withColumns(
        {
            "n_words": F.size("_w").cast("long"),
            "word_chars": F.length(F.array_join("_w", "")).cast("long"),
            "n_symbols": F.regexp_count(t, F.lit(SYMBOLS)).cast("long"),
            "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"),
            "n_repeat_words": repeat_words(F.col("_w")),
            "_judged": F.transform("_lines", lambda x: F.struct(x.alias("line"), line_fails(x, rules).alias("fails"))),
        }
    )
    failed = F.filter("_judged", lambda x: x["fails"])
    out = out.withColumns(
        {
            "base_failed": (F.col("n_words") < rules.min_words) | (100 * F.col("n_repeat_words") > rules.max_repeat_percent * F.col("n_words")),
            "n_lines_removed": F.size(failed).cast("long"),
            "n_words_removed": F.aggregate(F.transform(failed, lambda x: line_words(x["line"])), F.lit(0), lambda a, x: a + x).cast("long"),
        }
    )
    kept = ~F.col("base_failed") & (100 * F.col("n_words_removed") <= rules.max_lost_percent * F.col("n_words"))
    clean = F.array_join(F.transform(F.filter("_judged", lambda x: ~x["fails"]), lambda x: x["line"]), "\n")
    return out.withColumns({"kept": kept, "clean_text": clean}).drop("_w", "_lines", "_judged")


COLUMNS = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "n_lines_removed", "n_words_removed", "kept"]


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(read_table(spark, sf_dir, "documents").select("doc_id", "text")).select(*COLUMNS)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the rules keep, without their failing lines; texts without such a line are unchanged to the byte."""
    held = docs.select(F.struct(*docs.columns).alias("__row"), "text")  # names of columns can't clash with outputs
    # generated, so that the filter below doesn't work out the rules a second time
    found = judge(held).select("__row", F.explode(F.array(F.struct("kept", "n_lines_removed", "clean_text"))).alias("v")).where("v.kept")
    text = F.when(F.col("v.n_lines_removed") > 0, F.col("v.clean_text")).otherwise(F.col("__row.text"))
    made = {"text": text} | ({"n_chars": F.length(text).cast("long")} if "n_chars" in docs.columns else {})
    return found.select(*(made.get(c, F.col(f"__row.`{c}`")).alias(c) for c in docs.columns))


def sql(source: str = "documents", rules: LineRules = LineRules()) -> str:
    r = rules
    return rf"""
WITH src AS (SELECT doc_id, row_number() OVER () AS rid, coalesce(text, '') AS t FROM {source}),
lw AS (SELECT rid, doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w,
         list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{NOT_SPACE}')) AS lines FROM src),
tri AS (SELECT rid, i, (w[i], w[i + 1], w[i + 2]) AS g FROM (SELECT rid, w, unnest(range(1, len(w) - 1)) AS i FROM lw WHERE len(w) >= 3)),
rep AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, g) AS c FROM tri) WHERE c >= 2),
cov AS (SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest([i, i + 1, i + 2]) AS p FROM rep) GROUP BY rid),
line AS (SELECT rid, l, len(regexp_extract_all(l, '[^\x20\x09-\x0D]+')) AS n FROM (SELECT rid, unnest(lines) AS l FROM lw)),
bad AS (SELECT rid, count(*) AS n_lines, sum(n) AS n_words FROM line WHERE
         length(l) - length(replace(l, '|', '')) >= {r.separators}
      OR len(regexp_extract_all(l, '{SYMBOLS}')) * 100 > length(l) * {r.symbol_percent}
      OR len(regexp_extract_all(l, '!!')) * 100 > n * {r.shout_percent}
      OR (n >= {r.open_line_words} AND NOT regexp_matches(l, '[.!?:;…。！？]'))
      OR (n <= {r.boilerplate_words} AND regexp_matches(lower(l), '{BOILERPLATE}'))
      GROUP BY rid),
st AS (SELECT lw.rid, doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
         CAST(len(regexp_extract_all(t, '{SYMBOLS}')) AS BIGINT) AS n_symbols,
         CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(cov.n, 0) AS BIGINT) AS n_repeat_words,
         CAST(coalesce(bad.n_lines, 0) AS BIGINT) AS n_lines_removed, CAST(coalesce(bad.n_words, 0) AS BIGINT) AS n_words_removed
       FROM lw LEFT JOIN cov ON cov.rid = lw.rid LEFT JOIN bad ON bad.rid = lw.rid),
verdict AS (SELECT *, n_words < {r.min_words} OR 100 * n_repeat_words > {r.max_repeat_percent} * n_words AS base_failed FROM st)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, n_lines_removed, n_words_removed,
       NOT base_failed AND 100 * n_words_removed <= {r.max_lost_percent} * n_words AS kept
FROM verdict"""
