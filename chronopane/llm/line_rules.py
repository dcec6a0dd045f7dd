"""Line-first quality rules, as DataFrame expressions only.

Each line with a word is judged by the rules of ``LINE_RULES``; lines that fail any rule are
removed, and a document that loses more than ``max_loss`` of its word characters is rejected.
All counts are arrays inside a row, so nothing is shuffled and a hot source or a repeated text
costs no more than another.

Defined results: a null or empty text has no words, fails the base rules and isn't kept. Lines
without a word are neither judged nor kept. ``clean_lines`` replaces columns of the names that
it adds and leaves all others alone.
"""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, fresh, let, text_of

#: Characters, endings and phrases (English, German, French, Spanish) of the rules.
SYMBOLS = r"[#*$%&|<>]"
ENDINGS = r"[.!?:;…。！？][\"'”’»)\]]*[\x20\x09-\x0D]*$"
SEPARATORS = r"[|›»•→]"
BOILERPLATE = (
    "lorem ipsum", "enable javascript", "cookie policy", "uses cookies", "privacy policy", "terms of use", "terms of service", "all rights reserved", "click here", "sign up now", "subscribe to", "share this", "read more",
    "javascript aktivieren", "verwendet cookies", "datenschutzerklärung", "nutzungsbedingungen", "alle rechte vorbehalten", "hier klicken", "jetzt anmelden",
    "activez javascript", "utilise des cookies", "politique de confidentialité", "conditions d'utilisation", "tous droits réservés", "cliquez ici", "lire la suite",
    "active javascript", "utiliza cookies", "política de privacidad", "términos de uso", "todos los derechos reservados", "haz clic aquí", "haga clic aquí", "leer más",
)


def has_phrase(text: Column) -> Column:
    """Whether a phrase of ``BOILERPLATE`` stands in a text, in any case."""
    return let(F.lower(text), lambda x: reduce(or_, [F.contains(x, F.lit(p)) for p in BOILERPLATE]))


def line_rules(line: Column, phrases: Column | None = None) -> dict[str, Column]:
    """What a line fails, by rule; ``phrases`` says whether any line of the text has a phrase."""
    # removing runs is much cheaper than counting matches one by one
    left = lambda drop: F.length(F.regexp_replace(line, F.lit(drop), F.lit("")))
    return {
        "no_ending": ~line.rlike(ENDINGS),
        "navigation": F.regexp_count(line, F.lit(SEPARATORS)) >= 2,
        "boilerplate": has_phrase(line) if phrases is None else phrases & has_phrase(line),
        "symbols": F.regexp_count(line, F.lit(SYMBOLS)) * 10 > left(r"[\x20\x09-\x0D]+"),
        "shouting": left(r"\P{Lu}+") * 2 > left(r"\P{L}+"),
    }


def failed(line: Column, phrases: Column | None = None) -> Column:
    return reduce(or_, line_rules(line, phrases).values())


def word_array(text: Column) -> Column:
    return F.array_remove(F.split(text, r"[\x20\x09-\x0D]+"), "")


#: Windows are numbered in so many bits beside a part of their hash; longer texts sort whole windows.
PLACE_BITS = 20


def repeated_window_words(words: Column, size: int = 3) -> Column:
    """Words that lie in windows of ``size`` words found twice or more in the array.

    Hashes point out the windows that may repeat (few, in most texts), sorted as plain numbers that
    also hold the window's place; only those are then compared word by word.
    """

    def exact(w: Column, places: Column) -> Column:
        windows = F.transform(places, lambda i: F.struct(F.struct(*[F.get(w, i + k).alias(f"w{k}") for k in range(size)]).alias("words"), i.alias("place")))

        def among(s: Column) -> Column:
            same = lambda x, i: F.coalesce(F.get(s, i)["words"] == x["words"], F.lit(False))
            found = F.filter(s, lambda x, i: same(x, i - 1) | same(x, i + 1))
            return F.size(F.array_distinct(F.flatten(F.transform(found, lambda x: F.array(*[x["place"] + k for k in range(size)])))))

        return let(F.sort_array(windows), among)

    def count(w: Column) -> Column:
        places = F.sequence(F.lit(0), F.size(w) - size)
        packed = F.transform(places, lambda i: F.shiftleft(F.xxhash64(*[F.get(w, i + k) for k in range(size)]), PLACE_BITS).bitwiseOR(i.cast("long")))

        def candidates(s: Column) -> Column:
            part = lambda x: F.shiftright(x, PLACE_BITS)
            same = lambda x, i: F.coalesce(part(F.get(s, i)) == part(x), F.lit(False))
            again = F.filter(s, lambda x, i: same(x, i - 1) | same(x, i + 1))
            return F.transform(again, lambda x: x.bitwiseAND((1 << PLACE_BITS) - 1).cast("int"))

        few = let(let(F.sort_array(packed), candidates), lambda p: F.when(F.size(p) == 0, F.lit(0)).otherwise(exact(w, p)))
        return F.when(F.size(w) < size, F.lit(0)).when(F.size(w) <= 1 << PLACE_BITS, few).otherwise(exact(w, places))

    return let(words, count)


def clean_lines(docs: DataFrame, text: str = "text", max_loss: float = 0.5) -> DataFrame:
    """Adds ``clean_text``, the counts of the base rules, ``base_failed``, ``kept_chars`` and ``kept``."""
    t = text_of(text)
    lines = F.filter(F.split(t, "\n"), lambda x: x.rlike(WORD))
    chars = lambda s: F.length(F.regexp_replace(s, F.lit(r"[\x20\x09-\x0D]+"), F.lit(""))).cast("long")
    words, found = fresh(docs, "words", "lines")
    out = docs.withColumns({words: word_array(t), found: lines})
    out = out.withColumns(
        {
            "n_words": F.size(words).cast("long"),
            "word_chars": chars(t),
            "n_symbols": F.regexp_count(t, F.lit(SYMBOLS)).cast("long"),
            "n_dup_lines": let(F.col(found), lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
            "n_repeat_words": repeated_window_words(F.col(words)).cast("long"),
            # phrases hold no line breaks, so a text without any is looked at once and not line by line
            "clean_text": let(has_phrase(t), lambda any_: F.array_join(F.filter(found, lambda x: ~failed(x, any_)), "\n")),
        }
    )
    out = out.withColumns({"base_failed": (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")), "kept_chars": chars(F.col("clean_text"))})
    enough = F.col("kept_chars") >= F.col("word_chars") * F.lit(1 - max_loss)
    return out.withColumn("kept", ~F.col("base_failed") & enough).drop(words, found)


#: The same for DuckDB, over a view ``documents``, with the defaults.
SQL = r"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, text, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
    list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM t),
g AS (SELECT doc_id, row_number() OVER () AS id, text, words, lines, len(words) AS n FROM w),
windows AS (SELECT id, i, [words[i], words[i + 1], words[i + 2]] AS gram FROM (SELECT id, words, unnest(range(1, n - 1)) AS i FROM g WHERE n >= 3)),
again AS (SELECT id, i, count(*) OVER (PARTITION BY id, gram) AS c FROM windows),
covered AS (SELECT id, count(DISTINCT j) AS n_repeat_words FROM (SELECT id, unnest([i, i + 1, i + 2]) AS j FROM again WHERE c > 1) GROUP BY id),
c AS (SELECT g.*, coalesce(covered.n_repeat_words, 0) AS n_repeat_words,
    list_aggregate(list_transform(list_filter(lines, lambda x:
        regexp_matches(x, '[.!?:;…。！？]["''”’»)\]]*[\x20\x09-\x0D]*$')
        AND len(regexp_extract_all(x, '[|›»•→]')) < 2
        AND NOT regexp_matches(x, '(?i)(BOILERPLATE)')
        AND len(regexp_extract_all(x, '[#*$%&|<>]')) * 10 <= length(regexp_replace(x, '[\x20\x09-\x0D]+', '', 'g'))
        AND len(regexp_extract_all(x, '\p{Lu}')) * 2 <= len(regexp_extract_all(x, '\p{L}'))),
        lambda x: length(regexp_replace(x, '[\x20\x09-\x0D]+', '', 'g'))), 'sum') AS chars_kept
    FROM g LEFT JOIN covered USING (id)),
r AS (SELECT doc_id, n::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
    len(regexp_extract_all(text, '[#*$%&|<>]'))::BIGINT AS n_symbols,
    (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, n_repeat_words::BIGINT AS n_repeat_words,
    coalesce(chars_kept, 0)::BIGINT AS kept_chars FROM c)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND kept_chars >= word_chars * 0.5 AS kept, kept_chars
FROM (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM r)
""".replace("BOILERPLATE", "|".join(BOILERPLATE).replace("'", "''"))
