"""Quality rules, line first.

Each line with a word is judged by itself: lines without closing punctuation, navigation
lines and boilerplate lines are removed. A document is then rejected when the removed
lines held too much of its text. Before that, two rules on the whole document (too few
words, too many repeated word windows) fail it outright.

All of it stays in built-in functions, one row in, one row out, no shuffle. Repeated
windows of three words are found by sorting (hash, place) pairs packed in one long; where
44 bits of the hash do not tell the windows of a document apart, whole pairs are sorted.

Defined results: null text is empty text (no words, so base_failed); repeated rows are
judged alike; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.llm.common import BLANKS, let, table, words_of

LEAST_WORDS, MOST_REPEATED, MOST_LOST = 50, 50, 0.5
#: A line that is text ends in one of these, quotes and brackets aside.
CLOSING = r"""[.!?:;…。！？]["'”’»)\]]*\s*$"""
#: Phrases of page furniture in English, French, German and Spanish (a dot stands for a letter with an accent).
BOILERPLATE = (
    r"(?i)\b(accept (all )?cookies|cookie policy|privacy policy|terms of (use|service)|all rights reserved|enable javascript|lorem ipsum|sign (in|up)|log in|subscribe to|newsletter|share (this|on)|click here|read more|back to top|skip to content|powered by"
    r"|accepter les cookies|politique de confidentialit.|conditions d.utilisation|tous droits r.serv.s|mentions l.gales|se connecter|lire la suite|retour en haut|cliquez ici"
    r"|cookies akzeptieren|datenschutzerkl.rung|nutzungsbedingungen|alle rechte vorbehalten|jetzt anmelden|mehr erfahren|weiterlesen|nach oben|hier klicken"
    r"|aceptar (las )?cookies|pol.tica de privacidad|condiciones de uso|todos los derechos reservados|iniciar sesi.n|leer m.s|volver arriba|haga clic)(\b|$|\s)"
)
#: A line of navigation: three or more short items between separators.
NAVIGATION = r"^\s*[^|»›•·/]{1,30}(\s*[|»›•·]\s*[^|»›•·]{1,30}){2,}\s*$"
PLACE_BITS = 20


def line_passes(line: Column) -> Column:
    boiler = line.rlike(BOILERPLATE) & (F.length(line) < 200)
    return line.rlike(CLOSING) & ~line.rlike(NAVIGATION) & ~boiler


def _covered(starts: Column) -> Column:
    """Words in windows that begin at the given places; places rise."""
    gaps = F.transform(starts, lambda p, i: F.when(i == 0, F.lit(3)).otherwise(F.least(F.lit(3), p - F.get(starts, i - 1))))
    return F.aggregate(gaps, F.lit(0).cast("long"), lambda a, g: a + g)


def _repeated_words(df: DataFrame) -> DataFrame:
    """df with hashes array<long> of its windows -> adds n_repeat_words."""
    high = lambda h: h.bitwiseAND(F.lit(-1 << PLACE_BITS))
    n = F.size("hashes")
    df = df.withColumn("distinct", F.size(F.array_distinct("hashes")))
    repeats = F.col("distinct") < n
    apart = (F.size(F.array_distinct(F.transform("hashes", high))) == F.col("distinct")) & (n < 1 << PLACE_BITS)
    df = df.withColumn("way", F.when(~repeats, 0).when(apart, 1).otherwise(2))
    df = df.withColumn("packed", F.when(F.col("way") == 1, F.sort_array(F.transform("hashes", lambda h, i: high(h).bitwiseOR(i.cast("long"))))))
    df = df.withColumn("pairs", F.when(F.col("way") == 2, F.sort_array(F.transform("hashes", lambda h, i: F.struct(h.alias("h"), i.cast("long").alias("i"))))))
    same = lambda x, j: high(x) == high(F.get("packed", j))
    twice = F.filter("packed", lambda x, j: F.coalesce(same(x, j - 1), F.lit(False)) | F.coalesce(same(x, j + 1), F.lit(False)))
    place = lambda x: x.bitwiseAND(F.lit((1 << PLACE_BITS) - 1))
    alike = lambda x, j: x["h"] == F.get("pairs", j)["h"]
    both = F.filter("pairs", lambda x, j: F.coalesce(alike(x, j - 1), F.lit(False)) | F.coalesce(alike(x, j + 1), F.lit(False)))
    df = df.withColumn("starts", F.sort_array(F.when(F.col("way") == 1, F.transform(twice, place)).when(F.col("way") == 2, F.transform(both, lambda x: x["i"]))))
    return df.withColumn("n_repeat_words", F.when(F.col("way") == 0, F.lit(0).cast("long")).otherwise(_covered(F.col("starts"))))


def judge(docs: DataFrame, least_words: int = LEAST_WORDS, most_repeated: int = MOST_REPEATED, most_lost: float = MOST_LOST) -> DataFrame:
    """One row per document: its counts, lines, what is left as `cleaned`, and the verdict."""
    d = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    d = d.withColumn("words", words_of(F.col("text")))
    window = lambda i: F.xxhash64(F.get("words", i), F.get("words", i + 1), F.get("words", i + 2))
    starts = F.when(F.size("words") >= 3, F.sequence(F.lit(0), F.size("words") - 3)).otherwise(F.array().cast("array<int>"))
    d = d.withColumn("hashes", F.transform(starts, window))
    d = d.withColumn("n_words", F.size("words").cast("long")).drop("words")
    d = _repeated_words(d)
    d = d.withColumn("lines", F.filter(F.split("text", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    d = d.withColumn("good", F.filter("lines", line_passes))
    chars = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a + F.length(x))
    d = d.withColumn("all_chars", chars("lines")).withColumn("good_chars", chars("good"))
    failed = (F.col("n_words") < least_words) | (100 * F.col("n_repeat_words") > most_repeated * F.col("n_words"))
    lost = F.when(F.col("all_chars") > 0, 1 - F.col("good_chars") / F.col("all_chars")).otherwise(0.0)
    return d.select(
        "doc_id",
        "n_words",
        F.length(F.regexp_replace("text", BLANKS, "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("text", r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        "n_repeat_words",
        failed.alias("base_failed"),
        (~failed & (lost <= most_lost)).alias("kept"),
        lost.alias("lost"),
        F.array_join("good", "\n").alias("cleaned"),
    )


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = judge(table(spark, sf_dir, "documents"))
    return out.drop("lost", "cleaned")


_RE2 = {"closing": CLOSING.replace("'", "''"), "boiler": BOILERPLATE, "nav": NAVIGATION}
SQL = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT *, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
             list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM d),
g AS (SELECT r, i, words[i] || ' ' || words[i + 1] || ' ' || words[i + 2] AS g FROM (SELECT r, words, unnest(range(1, len(words) - 1)) AS i FROM w)),
t AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM g) WHERE n > 1),
c AS (SELECT r, count(DISTINCT i + k) AS n FROM t, range(3) AS x(k) GROUP BY r),
m AS (SELECT w.*, CAST(len(words) AS BIGINT) AS n_words, CAST(coalesce(c.n, 0) AS BIGINT) AS n_repeat_words,
             coalesce(list_sum(list_transform(lines, lambda x: length(x))), 0) AS all_chars,
             coalesce(list_sum(list_transform(list_filter(lines, lambda x: regexp_matches(x, '{_RE2["closing"]}') AND NOT regexp_matches(x, '{_RE2["nav"]}')
               AND NOT (regexp_matches(x, '{_RE2["boiler"]}') AND length(x) < 200)), lambda x: length(x))), 0) AS good_chars
      FROM w LEFT JOIN c USING (r)),
v AS (SELECT *, n_words < {LEAST_WORDS} OR 100 * n_repeat_words > {MOST_REPEATED} * n_words AS base_failed FROM m)
SELECT doc_id, n_words, CAST(length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
       CAST(length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g')) AS BIGINT) AS n_symbols,
       CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND (all_chars = 0 OR 1 - CAST(good_chars AS DOUBLE) / all_chars <= {MOST_LOST}) AS kept FROM v
"""
