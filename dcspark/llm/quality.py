"""Line-first cleaning: rules fail single lines, failing lines go, and a document that loses
too much of its text goes with them.  DataFrame expressions only, no shuffle.

Boilerplate phrases fail lines of up to `BOILERPLATE_CHARS` characters only: a longer line with
such a phrase is a paragraph that mentions it.  This bound is on a line, never on a text, and holds
at every size of table.  Windows of words are repeated if their words are, not their hashes.

Defined cases: a null text counts as empty; a text without words has zero counts and is not
kept; repeated rows are judged one by one and alike; an empty table gives an empty table; extra
columns of the input are not read by `judge` and are all returned by `clean`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_of, words_of

SYMBOLS = "#*$%&|<>"
MIN_WORDS, MAX_REPEAT_PERCENT, MAX_LOST_PERCENT = 50, 50, 50

#: Line rules as regular expressions that Java and RE2 read alike (fixed values).
HAS_WORD = r"[^\x20\x09-\x0D]"
SENTENCE = r"[.!?…。！？؟۔।։።]"
SEPARATORS = r"([|»•·][^|»•·]*){3}"
LOWER = r"\p{Ll}"
SHOUTED = r"(\p{Lu}[^\p{Lu}]*){10}"
BOILERPLATE = (
    r"(?i)(all rights reserved|privacy policy|terms of (use|service)|cookie (policy|settings)|we use cookies"
    r"|subscribe (now|to our)|sign up for|click here|read more|enable javascript|skip to (main )?content"
    r"|alle rechte vorbehalten|datenschutzerkl[äÄ]rung|cookie-richtlinie|hier klicken|jetzt abonnieren|mehr lesen"
    r"|todos los derechos reservados|pol[íÍ]tica de (privacidad|cookies)|haga clic|suscr[íÍ]bete|leer m[áÁ]s"
    r"|tous droits r[éÉ]serv[éÉ]s|politique de confidentialit[éÉ]|mentions l[éÉ]gales|cliquez ici|abonnez-vous|lire la suite)"
)
BOILERPLATE_CHARS = 240


def line_fails(line: Column) -> Column:
    """True for a line that any rule fails: no sentence punctuation in a line of three words or
    more, navigation separators, symbols in a third of the words, shouting, or boilerplate."""
    gaps = F.char_length(line) - F.char_length(F.translate(line, " ", ""))
    symbols = F.char_length(line) - F.char_length(F.translate(line, SYMBOLS, ""))
    return (
        ((gaps >= 2) & ~line.rlike(SENTENCE))
        | line.rlike(SEPARATORS)
        | ((symbols > 2) & (symbols * 3 > gaps + 1))
        | (~line.rlike(LOWER) & line.rlike(SHOUTED))
        | ((F.char_length(line) <= BOILERPLATE_CHARS) & line.rlike(BOILERPLATE))
    )


def _measured(docs: DataFrame, keep: list[str]) -> DataFrame:
    """`keep` plus the columns q_*: words, lines with a word, distinct lines that pass, and the
    base counts.  Each array is a column of its own, so lambdas index it and never rebuild it."""
    base = docs.select(*keep, text_of().alias("q_text"))
    arrays = base.select(
        "*",
        words_of(F.col("q_text")).alias("q_words"),
        F.filter(F.split("q_text", "\n"), lambda x: x.rlike(HAS_WORD)).alias("q_lines"),
    )
    n = F.size("q_words")
    arrays = arrays.select(
        "*",
        F.array_distinct("q_lines").alias("q_once"),
        F.when(
            n >= 3,
            F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get("q_words", i), F.get("q_words", i + 1), F.get("q_words", i + 2))),
        ).otherwise(F.array().cast("array<bigint>")).alias("q_grams"),
    )
    # Windows in order of hash and words, so that equal ones are neighbours; built only where some
    # hash repeats, and the words decide.
    arrays = arrays.select(
        "*",
        F.when(
            F.size(F.array_distinct("q_grams")) < F.size("q_grams"),
            F.sort_array(F.transform("q_grams", lambda h, i: F.struct(h.alias("h"), F.get("q_words", i).alias("a"), F.get("q_words", i + 1).alias("b"), F.get("q_words", i + 2).alias("c"), i.alias("i")))),
        ).alias("q_order"),
    )
    alike = lambda x, y: (x["h"] == y["h"]) & (x["a"] == y["a"]) & (x["b"] == y["b"]) & (x["c"] == y["c"])
    same = lambda x, k: F.coalesce(alike(F.get("q_order", k), x), F.lit(False))
    repeated = F.filter("q_order", lambda x, k: same(x, k - 1) | same(x, k + 1))
    covered = F.array_distinct(F.flatten(F.transform(repeated, lambda x: F.array(x["i"], x["i"] + 1, x["i"] + 2))))
    passed = F.filter("q_once", lambda x: ~line_fails(x))
    chars = lambda lines: F.char_length(F.array_join(lines, ""))
    return arrays.select(
        *keep,
        "q_text",
        passed.alias("q_passed"),
        chars("q_lines").alias("q_line_chars"),
        F.size("q_words").cast("long").alias("q_n_words"),
        F.char_length(F.array_join("q_words", "")).cast("long").alias("q_word_chars"),
        (F.char_length("q_text") - F.char_length(F.translate("q_text", SYMBOLS, ""))).cast("long").alias("q_n_symbols"),
        (F.size("q_lines") - F.size("q_once")).cast("long").alias("q_n_dup_lines"),
        F.coalesce(F.size(F.when(F.col("q_order").isNotNull(), covered)), F.lit(0)).cast("long").alias("q_n_repeat_words"),
    )


def _verdicts(measured: DataFrame) -> DataFrame:
    failed = (F.col("q_n_words") < MIN_WORDS) | (100 * F.col("q_n_repeat_words") > MAX_REPEAT_PERCENT * F.col("q_n_words"))
    return measured.select(
        "*", failed.alias("q_failed"), F.char_length(F.array_join("q_passed", "")).alias("q_kept_chars")
    ).select(
        "*",
        (~F.col("q_failed") & (100 * (F.col("q_line_chars") - F.col("q_kept_chars")) <= MAX_LOST_PERCENT * F.col("q_line_chars"))).alias("q_kept"),
    )


def judge(docs: DataFrame) -> DataFrame:
    """One row per document: the base counts, both verdicts and the characters of lines kept."""
    return _verdicts(_measured(docs, ["doc_id"])).select(
        "doc_id",
        F.col("q_n_words").alias("n_words"),
        F.col("q_word_chars").alias("word_chars"),
        F.col("q_n_symbols").alias("n_symbols"),
        F.col("q_n_dup_lines").alias("n_dup_lines"),
        F.col("q_n_repeat_words").alias("n_repeat_words"),
        F.col("q_failed").alias("base_failed"),
        F.col("q_kept").alias("kept"),
        F.col("q_line_chars").cast("long").alias("line_chars"),
        F.col("q_kept_chars").cast("long").alias("kept_chars"),
    )


def clean(docs: DataFrame) -> DataFrame:
    """The documents that are kept, without the lines that failed; all columns of the input."""
    out = {c: F.col(c) for c in docs.columns}
    out["text"] = F.array_join("q_passed", "\n")
    if "n_chars" in out:
        out["n_chars"] = F.char_length(out["text"]).cast(docs.schema["n_chars"].dataType)
    # A term that never decides but isn't deterministic: a filter on it stays above the arrays,
    # where pushing it down would build them anew inside every lambda.
    fixed = F.monotonically_increasing_id() >= 0
    return _verdicts(_measured(docs, docs.columns)).withColumn("q_kept", F.col("q_kept") & fixed).filter("q_kept").select(*(v.alias(k) for k, v in out.items()))
