"""License scans: spans of normalised text against license templates by Dice over word bigrams.

Everything is DataFrame functions. The templates are a table (``license_templates.json`` beside
this module, or the caller's): short notices, headers of files and full license texts. A span is a
run of words, across lines, as long as a template at most, that begins and ends with bigrams of it.
With ``c`` distinct bigrams of the template in the span, ``u`` bigrams in it that aren't the
template's, and ``b`` distinct bigrams of the template, Dice is ``2 c / (c + u + b)``.

Size bounds prune twice, and lose nothing: a span of a Dice of ``d`` holds at least
``d / (2 - d)`` of a template's bigrams. So it holds one of certain words of each template (those
in more bigrams than may be missing), which one regular expression looks for, and texts without
any go no further; and of the others, a text meets only templates of which it holds as many
bigrams. Spans that overlap are one notice, named by the most similar template.

Cases: null, empty and white-space texts have no license; equal texts are scanned once and have
equal results, repeated rows one row each; of equally similar templates the longer, then the first
by name is taken; templates of one word are refused; other columns of the input don't matter; an
empty table gives no rows.
"""

from __future__ import annotations

import json
import re
from math import ceil
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table, text_key

LEAST_DICE = 0.75
#: Distinct template bigrams that are broadcast, at most; more are joined.
BROADCAST_GRAMS = 1_000_000
# Words that say little about a text; they are looked for only where a template has no others.
_COMMON = frozenset("a all an and any are as at be by can do for free from have in is it may no not of on one or other see shall that the they this to under use used was will with without work you your".split())
_UNIT = 1 << 24
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def template_table(path: str | None = None) -> list[tuple[str, str]]:
    """``(license, text)`` of a JSON file, the package's own by default."""
    stated = json.loads(Path(path or Path(__file__).with_name("license_templates.json")).read_text(encoding="utf-8"))
    return [(t["license"], t["text"]) for t in stated]


def normal_words(text: str) -> list[str]:
    """ASCII lower case letters and digits, by the rule of :func:`_words`."""
    return re.findall("[a-z0-9]+", text.translate(str.maketrans(_UPPER, _LOWER)))


def template_bigrams(text: str) -> list[str]:
    """Distinct word bigrams."""
    words = normal_words(text)
    return sorted({" ".join(p) for p in zip(words, words[1:], strict=False)})


def least_shared(grams: int, least: float) -> int:
    """Bigrams of a template that a span of a Dice of ``least`` shares at least."""
    return ceil(grams * least / (2 - least) - 1e-9)


def telling_words(grams: list[str], least: float) -> set[str]:
    """Words of which a span of a Dice of ``least`` holds one: they are in more bigrams than it may miss."""
    missing, chosen, left = len(grams) - least_shared(len(grams), least), set(), [set(g.split()) for g in grams]
    covered = 0
    while covered <= missing:
        words = {w for g in left for w in g}
        best = max(sorted(words), key=lambda w: (w not in _COMMON, sum(w in g for g in left), len(w)))
        chosen.add(best)
        covered += sum(best in g for g in left)
        left = [g for g in left if best not in g]
    return chosen


def _any_of(words: list[str]) -> str:
    """A regular expression for any of the words that tries their first letters first."""
    by = {c: [w[1:] for w in words if w[0] == c] for c in sorted({w[0] for w in words})}
    return "|".join(f"{c}(?:{'|'.join(rest)})" for c, rest in by.items())


def _words(text: Column) -> Column:
    plain = F.trim(F.regexp_replace(F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER), "[^a-z0-9]+", " "))
    return F.split(plain, " ")


def spans(texts: DataFrame, key: str, text: str, templates: list[tuple[str, str]], least: float = LEAST_DICE) -> DataFrame:
    """``(key, first, last, license, dice)`` of the notices of each text: word positions and the nearest license."""
    spark = texts.sparkSession
    grams = [template_bigrams(t) for _, t in templates]
    if not all(grams):
        raise ValueError("a template needs two words or more")
    sizes = [len(normal_words(t)) - 1 for _, t in templates]
    rows = [(g, k, name, sizes[k], len(grams[k]), least_shared(len(grams[k]), least)) for k, (name, _) in enumerate(templates) for g in grams[k]]
    known = spark.createDataFrame(rows, "gram string, template int, license string, pairs int, grams int, needed int")
    known = F.broadcast(known) if len(rows) <= BROADCAST_GRAMS else known
    named = _any_of(sorted({w for g in grams for w in telling_words(g, least)}))
    held = texts.where(F.col(text).rlike(f"(?<![A-Za-z0-9])(?i:{named})(?![A-Za-z0-9])")).select(F.col(key).alias("key"), _words(F.col(text)).alias("words")).dropDuplicates(["key"])
    pairs = F.zip_with(F.slice("words", 1, F.size("words") - 1), F.slice("words", 2, F.size("words") - 1), lambda a, b: F.concat_ws(" ", a, b))
    hits = held.where(F.size("words") > 1).select("key", F.posexplode(pairs).alias("pos", "gram")).join(known, "gram")
    each = Window.partitionBy("key", "template")
    hits = hits.withColumn("met", F.count("*").over(each)).where(F.col("met") >= F.col("needed"))
    # Positions in units of the template's length, so that one frame fits all templates.
    ahead = each.orderBy(F.expr(f"cast(pos as long) * {_UNIT} div pairs")).rangeBetween(0, _UNIT - 1)
    dice = 2 * F.col("shared") / (F.col("shared") + F.col("last") - F.col("pos") + 1 - F.col("inside") + F.col("grams"))
    inside = F.size(F.collect_set("gram").over(ahead)).alias("shared"), F.count("*").over(ahead).alias("inside"), F.max("pos").over(ahead).alias("last")
    found = hits.select("key", "pos", "template", "license", "grams", *inside)
    found = found.withColumn("dice", dice).where(F.col("dice") >= least)
    before = F.max("last").over(Window.partitionBy("key").orderBy("pos", "last", "template").rowsBetween(Window.unboundedPreceding, -1))
    begins = (F.col("before").isNull() | (F.col("pos") > F.col("before"))).cast("int")
    found = found.withColumn("before", before).withColumn("begins", begins)
    found = found.withColumn("notice", F.sum("begins").over(Window.partitionBy("key").orderBy("pos", "last", "template").rowsBetween(Window.unboundedPreceding, 0)))
    best = F.max_by(F.struct("license", "dice"), F.struct("dice", "grams", -F.col("template")))
    return found.groupBy("key", "notice").agg(F.min("pos").alias("first"), (F.max("last") + 1).alias("last"), best.alias("best")).select("key", "first", "last", "best.license", "best.dice")


def scan(docs: DataFrame, ident: str = "doc_id", text: str = "text", templates: list[tuple[str, str]] | None = None, least: float = LEAST_DICE) -> DataFrame:
    """``(ident, n_notices, licenses, best_license, best_dice)`` of each row of ``docs``.

    ``licenses`` lists the licenses of all notices by name, ``best_*`` tell the nearest of all
    (null without any).
    """
    keyed = docs.select(F.col(ident).alias("ident"), text_key(text).alias("key"), F.col(text).alias("text"))
    found = spans(keyed, "key", "text", templates or template_table(), least)
    told = found.groupBy("key").agg(
        F.count("*").alias("n"),
        F.array_join(F.array_sort(F.collect_set("license")), ",").alias("licenses"),
        F.max(F.struct("dice", "license")).alias("best"),
    )
    top = F.expr("best.license"), F.round(F.expr("best.dice"), 6)
    return keyed.select("ident", "key").join(told, "key", "left").select(
        F.col("ident").alias(ident), F.coalesce("n", F.lit(0)).cast("long").alias("n_notices"), F.coalesce("licenses", F.lit("")).alias("licenses"), top[0].alias("best_license"), top[1].alias("best_dice")
    )


# -- registered query ---------------------------------------------------------------------------------


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The licenses that all documents name or hold."""
    return scan(table(spark, sf_dir, "documents"))


def _sql() -> str:
    stated = template_table()
    rows = ",\n".join(f"({k}, '{n}', {len(normal_words(t)) - 1}, [{', '.join(repr(g) for g in template_bigrams(t))}])" for k, (n, t) in enumerate(stated))
    return f"""
WITH t(template, license, pairs, grams) AS (VALUES {rows}),
d AS (SELECT row_number() OVER () AS r, doc_id, text FROM documents),
w AS (SELECT r, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[a-z0-9]+') AS w FROM d),
p AS (SELECT r, unnest(range(0, len(w) - 1)) AS pos, unnest(list_transform(range(1, len(w)), lambda k: w[k] || ' ' || w[k + 1])) AS gram FROM w WHERE len(w) > 1),
g AS (SELECT template, license, pairs, len(grams) AS b, unnest(grams) AS gram FROM t),
h AS (SELECT r, pos, p.gram, template, license, pairs, b FROM p JOIN g ON p.gram = g.gram),
few AS (SELECT r, template FROM h GROUP BY r, template, b HAVING count(*) >= ceil(b * {LEAST_DICE} / {2 - LEAST_DICE} - 1e-9)),
s AS (SELECT x.r, x.pos, x.template, x.license, x.b, count(DISTINCT y.gram) AS c, count(*) AS n, max(y.pos) AS last
  FROM (SELECT h.* FROM h JOIN few USING (r, template)) x JOIN h y ON x.r = y.r AND x.template = y.template AND y.pos >= x.pos AND y.pos < x.pos + x.pairs
  GROUP BY x.r, x.pos, x.template, x.license, x.b),
f AS (SELECT *, 2.0::DOUBLE * c / (c + last - pos + 1 - n + b) AS dice FROM s WHERE 2.0::DOUBLE * c / (c + last - pos + 1 - n + b) >= {LEAST_DICE}),
m AS (SELECT *, max(last) OVER (PARTITION BY r ORDER BY pos, last, template ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM f),
k AS (SELECT *, sum(CASE WHEN before IS NULL OR pos > before THEN 1 ELSE 0 END) OVER (PARTITION BY r ORDER BY pos, last, template ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS notice FROM m),
o AS (SELECT r, notice, license, dice FROM (SELECT *, row_number() OVER (PARTITION BY r, notice ORDER BY dice DESC, b DESC, template) AS best FROM k) WHERE best = 1),
a AS (SELECT r, count(*) AS n, string_agg(DISTINCT license, ',' ORDER BY license) AS licenses FROM o GROUP BY r),
e AS (SELECT r, license, dice FROM (SELECT *, row_number() OVER (PARTITION BY r ORDER BY dice DESC, license DESC) AS best FROM o) WHERE best = 1)
SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_notices, coalesce(licenses, '') AS licenses, license AS best_license, round(dice, 6) AS best_dice
FROM d LEFT JOIN a USING (r) LEFT JOIN e USING (r)
"""


QUERIES = {"op10_license_scan": op10_license_scan}
SQL = {"op10_license_scan": _sql()}
