"""Personal data with offsets into the source, disguises included.

Base spans are found on the text as it is. Then transducers rewrite the text, each keeping for
every character of its output the source characters that it stands for: look-alike letters and
other scripts' digits become ASCII, invisible characters vanish, spelled digits become digits,
and written-out or bracketed "at" and "dot" become signs where they join what could be an
address. Identifiers found on the result are mapped back to source offsets (code points, end
exclusive) and added unless a base span of their kind covers them already.

A disguise counts only if it took part in the span and the span's ends aren't inside a word of
another script, so clean text in any language stays as it is.

Words for digits and signs are those of English, German, French and Spanish.

Defined results: null and empty texts have no spans. Very long texts take linear time, but for a
logarithm of the number of their spans. Spans of different kinds may overlap; ``redact`` replaces merged ranges. Rows
are independent: repeated rows have equal spans, extra columns pass through, and ``find_spans``
replaces a column of the name that it adds. A table without rows gives one without rows.
"""

from __future__ import annotations

import bisect
import re
import unicodedata

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
SPANS = "array<struct<kind: string, start: int, end: int, base: boolean>>"

#: Look-alikes of ASCII letters and signs, invisible characters, words for digits.
LOOK_ALIKES = {
    "а": "a", "в": "b", "с": "c", "ԁ": "d", "е": "e", "һ": "h", "і": "i", "ј": "j", "к": "k", "м": "m", "н": "h", "о": "o", "р": "p", "ѕ": "s", "т": "t", "у": "y", "х": "x", "А": "A", "В": "B", "С": "C", "Е": "E", "Н": "H", "І": "I", "Ј": "J", "К": "K", "М": "M", "О": "O", "Р": "P", "Ѕ": "S", "Т": "T", "Х": "X",
    "α": "a", "ε": "e", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "Α": "A", "Β": "B", "Ε": "E", "Η": "H", "Ι": "I", "Κ": "K", "Μ": "M", "Ν": "N", "Ο": "O", "Ρ": "P", "Τ": "T", "Χ": "X", "ı": "i", "ɡ": "g", "ℓ": "l",
    "․": ".", "。": ".", "｡": ".", "‐": "-", "‑": "-", "‒": "-", "–": "-", "−": "-", " ": " ", " ": " ", " ": " ", " ": " ",
}
INVISIBLE = "­​‌‍⁠﻿"
SPELLED = {
    "zero": "0", "oh": "0", "one": "1", "two": "2", "three": "3", "four": "4", "five": "5", "six": "6", "seven": "7", "eight": "8", "nine": "9",
    "null": "0", "eins": "1", "zwei": "2", "zwo": "2", "drei": "3", "vier": "4", "fünf": "5", "sechs": "6", "sieben": "7", "acht": "8", "neun": "9",
    "zéro": "0", "un": "1", "deux": "2", "trois": "3", "quatre": "4", "cinq": "5", "sept": "7", "huit": "8", "neuf": "9",
    "cero": "0", "uno": "1", "dos": "2", "tres": "3", "cuatro": "4", "cinco": "5", "seis": "6", "siete": "7", "ocho": "8", "nueve": "9",
}
#: The signs' names in English, German, French and Spanish.
DOT_NAMES = ("dot", "punkt", "point", "punto")
AT, DOT, PLUS = "(?:at|ät|klammeraffe|arobase|arroba)", "(?:" + "|".join(DOT_NAMES) + ")", "(?:plus|más)"

#: Last labels of names with a written-out dot.
LAST_LABELS = ("com", "org", "net", "edu", "gov", "info", "biz", "io", "co", "dev", "app", "ai", "me", "eu", "uk", "de", "fr", "es", "it", "nl", "ch", "at", "us", "ca", "au", "jp", "in", "br")

#: With both signs written out any last label counts but words that no name ends with and that follow "dot" in prose.
NOT_LABELS = ("and", "or", "but", "the", "then", "than", "that", "this", "there", "where", "when", "while", "which", "who", "he", "she", "we", "you", "they", "was", "were", "are", "has", "had", "have", "will", "with", "from", "for", "on", "of", "und", "der", "die", "das", "ist", "wir", "mit", "von", "les", "des", "que", "qui", "est", "dans", "pour", "los", "las", "por", "para", "con")

DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"(?<![0-9])[0-9](?:[\x20-]?[0-9])++")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile("[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        x = ord(d) - 48
        if k % 2:
            x = 2 * x - 9 * (x > 4)
        total += x
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """As the leftmost non-overlapping matches of the address pattern, in linear time."""
    out, at, floor = [], text.find("@"), 0
    while at >= 0:
        start = at
        while start > floor and text[start - 1] in LOCAL:
            start -= 1
        end = None
        if start < at and (m := DOMAIN.match(text, at + 1)):
            end = m.end()
            out.append((start, end))
        # what stands before this sign can't be part of a later local part, which ends at a sign
        floor = end or at + 1
        at = text.find("@", floor)
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Base spans by kind, then start."""
    out = [("email", *s) for s in emails(text)] if "@" in text else []
    if DIGIT.search(text):
        for m in IP.finditer(text):
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
                out.append(("ip", *m.span()))
        for m in CARD.finditer(text):
            if m.end() - m.start() <= 37 and 13 <= len(d := re.sub("[ -]", "", m[0])) <= 19 and luhn(d):
                out.append(("card", *m.span()))
        if "+" in text:
            for m in PHONE.finditer(text):
                if 9 <= sum("0" <= c <= "9" for c in m[0]) <= 15:
                    out.append(("phone", *m.span()))
    return out


class Tape:
    """Rewritten text; output character k stands for source characters [start[k], end[k])."""

    def __init__(self, text: str):
        self.text, self.start, self.end, self.changed = text, list(range(len(text))), list(range(1, len(text) + 1)), [False] * len(text)

    def rewrite(self, pattern: re.Pattern, replace) -> None:
        """``replace(match)`` gives the new text; None, or the same text, leaves the match alone."""
        text, start, end, changed, last, hit = [], [], [], [], 0, False
        for m in pattern.finditer(self.text):
            new = replace(m)
            if new is None or new == m[0] or m.end() == m.start():
                continue
            hit = True
            a, b = m.span()
            text.append(self.text[last:a])
            start += self.start[last:a]
            end += self.end[last:a]
            changed += self.changed[last:a]
            text.append(new)
            start += [self.start[a]] * len(new)
            end += [self.end[b - 1]] * len(new)
            changed += [True] * len(new)
            last = b
        if hit:
            self.text = "".join(text) + self.text[last:]
            self.start = start + self.start[last:]
            self.end = end + self.end[last:]
            self.changed = changed + self.changed[last:]


def fold(c: str) -> str | None:
    """ASCII for a look-alike, nothing for an invisible character, None for any other."""
    if c in INVISIBLE:
        return ""
    if c in LOOK_ALIKES:
        return LOOK_ALIKES[c]
    if c.isdecimal():
        return str(unicodedata.digit(c))
    if "！" <= c <= "～":
        return chr(ord(c) - 0xFEE0)
    if "\U0001d400" <= c <= "\U0001d7ff":
        n = unicodedata.normalize("NFKC", c)
        return n if n.isascii() else None
    return None


BEYOND = re.compile(r"[^\x00-\x7f]")
#: Anything that may be a disguise; most texts have nothing of it and go no further.
FOLDS = re.compile("[" + "".join(map(re.escape, LOOK_ALIKES)) + INVISIBLE + r"！-～\U0001d400-\U0001d7ff]|(?![0-9])\d")


def spoken(pattern: str) -> re.Pattern:
    """A pattern, in any case, in which AT, DOT, PLUS and DIGIT stand for their names in all languages."""
    digit = "(?:" + "|".join(sorted(SPELLED, key=lambda w: (-len(w), w))) + ")"
    for name, value in (("OCTET", r"(?:DIGIT(?![A-Za-z])|[0-9])(?:[\s_-]{0,2}(?:DIGIT(?![A-Za-z])|[0-9])){0,40}+"), ("DIGIT", digit), ("PLUS", PLUS), ("AT", AT), ("DOT", DOT)):
        pattern = pattern.replace(name, value)
    return re.compile("(?i)" + pattern)


def branches(words) -> str:
    """A pattern for any of some words, shared first letters tried once."""
    by = {}
    for w in sorted(words):
        by.setdefault(w[0], []).append(w[1:])
    return "(?:" + "|".join(re.escape(c) + ("(?:" + "|".join(sorted(rest, key=len, reverse=True)) + ")" if len(rest) > 1 else rest[0]) for c, rest in by.items()) + ")"


#: On lower-case text and each with a first character that most places don't have, so that most texts are passed by
#: quickly: brackets, a written-out at or dot, a sign between blanks, and numbers in which words for digits stand.
GATE_BRACKET = re.compile(rf"[\(\[{{<]\s?(?:{AT}|@|{DOT}|\.)\s?[\)\]}}>]")
GATE_DOT = re.compile(rf"[ _]{DOT}[ _]")
GATE_AT = re.compile(rf"[ _]{AT}[ _][a-z0-9-]+\.[a-z0-9-]")
GATE_SIGN = re.compile(r"\s@|@\s")
GATE_PLUS = re.compile(rf"{PLUS}\s+[0-9]")
GATE_WORD = re.compile(rf"[^a-z]{branches(SPELLED)}(?:(?:[\s_-]{{0,2}}|\.)(?:{branches(SPELLED)}|[0-9])){{2}}")
GATE_NUMBER = re.compile(rf"[0-9](?:[\s_-]{{0,2}}|\.){branches(SPELLED)}")
#: Letters that count as ASCII ones in patterns that ignore case, but not on lower-case text.
ODD_CASES = re.compile("[İıſK]")


def worded(text: str) -> bool:
    """Whether one of the rules below may fire; more texts than those may pass."""
    if not text.isascii() and ODD_CASES.search(text):
        return True
    low = text.lower()
    return bool(
        GATE_BRACKET.search(low)
        or (any(w in low for w in DOT_NAMES) and GATE_DOT.search(low))
        or GATE_AT.search(low)
        or ("@" in low and GATE_SIGN.search(low))
        or GATE_PLUS.search(low)
        or GATE_NUMBER.search(low)
        or GATE_WORD.search("\n" + low)
    )


BRACKETED_AT = spoken(r"(?<=[A-Za-z0-9])\s?[\(\[{<]\s?(?:AT|@)\s?[\)\]}>]\s?(?=[A-Za-z0-9])")
BRACKETED_DOT = spoken(r"(?<=[A-Za-z0-9])\s?[\(\[{<]\s?(?:DOT|\.)\s?[\)\]}>]\s?(?=[A-Za-z0-9])")
WORD_DOT = spoken(r"(?<=[A-Za-z0-9])[ _]DOT[ _](?=[A-Za-z0-9])")
SPACED_AT = re.compile(r"(?<=[A-Za-z0-9])\s?@\s?(?=[A-Za-z0-9-]{1,63}(?:\.[A-Za-z0-9-]{1,63}){0,8}\.[A-Za-z]{2,})")
#: Written-out signs count only inside a whole address or between four numbers.
SAID = spoken(r"[ _](?:DOT|AT)[ _]")
ADDRESS_SAID = spoken(
    r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}(?:[ _]DOT[ _][A-Za-z0-9_%+-]{1,64}){0,4}([ _]AT[ _]|@)"
    r"(?:(?<=[ _])[A-Za-z0-9-]{1,63}(?:(?:[ _]DOT[ _]|\.)[A-Za-z0-9-]{1,63}){0,5}[ _]DOT[ _](?!(?:" + "|".join(NOT_LABELS) + r")(?![A-Za-z0-9-]))[A-Za-z]{2,24}"
    r"|[A-Za-z0-9-]{1,63}(?:(?:[ _]DOT[ _]|\.)[A-Za-z0-9-]{1,63}){0,5}(?:[ _]DOT[ _]|\.)(?:" + "|".join(LAST_LABELS) + r"))(?![A-Za-z0-9-])"
)
NUMBERS_SAID = spoken(r"(?<![0-9.])[0-9]{1,3}(?:(?:[ _]DOT[ _]|\.)[0-9]{1,3}){3}(?![0-9.])")
#: Four dotted groups of digits and words for digits; groups of other than one to three are turned down after the match.
OCTETS_SAID = spoken(r"(?<![A-Za-z0-9.])(OCTET)(?:[ _]DOT[ _]|\.)(OCTET)(?:[ _]DOT[ _]|\.)(OCTET)(?:[ _]DOT[ _]|\.)(OCTET)(?![A-Za-z]|\.[0-9])")
DIGIT_RUN = spoken(r"(?:\bPLUS\s+)?(?<![A-Za-z])(?:DIGIT|[0-9])(?:[\s-]{0,2}(?:DIGIT|[0-9])(?![A-Za-z]|(?<=[a-z])[0-9])){6,40}(?![A-Za-z])")
ONE_DIGIT_WORD = spoken(r"DIGIT|PLUS\s+")
DIGITS_APART = spoken(r"(DIGIT)[\s-]+(?=DIGIT)")


def digit_of(word: re.Match) -> str:
    """A digit, or the sign that a number begins with."""
    return SPELLED.get(word[0].lower().replace("ſ", "s"), "+")


def address_said(m: re.Match) -> str:
    """An address with its signs; the last written-out at is the sign, earlier ones belong to the local part."""
    a, b = m.span(1)
    return WORD_DOT.sub(".", m.string[m.start() : a]) + "@" + WORD_DOT.sub(".", m.string[b : m.end()])


def digits_said(m: re.Match) -> str | None:
    """A run of digits and words for digits, as digits with the separators that numbers have."""
    if not ONE_DIGIT_WORD.search(m[0]):
        return None
    return ONE_DIGIT_WORD.sub(digit_of, DIGITS_APART.sub(r"\1", m[0]))


def octets_said(m: re.Match) -> str | None:
    """An address of four groups, if words for digits stand in it."""
    if not ONE_DIGIT_WORD.search(m[0]):
        return None
    groups = [ONE_DIGIT_WORD.sub(digit_of, re.sub(r"[\s_-]", "", g)) for g in m.groups()]
    return ".".join(groups) if all(len(g) <= 3 for g in groups) else None


def disguised_spans(text: str) -> list[tuple[str, int, int]]:
    """Spans on the rewritten text in which a disguise took part, in source offsets."""
    folds = not text.isascii() and FOLDS.search(text)
    if not folds and not worded(text):
        return []
    tape = Tape(text)
    if folds:
        tape.rewrite(BEYOND, lambda m: fold(m[0]))
    if not folds or worded(tape.text):
        tape.rewrite(BRACKETED_AT, lambda m: "@")
        tape.rewrite(BRACKETED_DOT, lambda m: ".")
        tape.rewrite(OCTETS_SAID, octets_said)
        tape.rewrite(DIGIT_RUN, digits_said)
        if SAID.search(tape.text):
            # a written-out sign is one only inside an address or between numbers
            tape.rewrite(ADDRESS_SAID, address_said)
            tape.rewrite(NUMBERS_SAID, lambda m: WORD_DOT.sub(".", m[0]))
    if "@" in tape.text:
        tape.rewrite(SPACED_AT, lambda m: "@" if len(m[0]) > 1 else None)
    out = []
    for kind, a, b in base_spans(tape.text):
        if any(tape.changed[a:b]) or tape.start[b - 1] - tape.start[a] != b - 1 - a:
            s, e = tape.start[a], tape.end[b - 1]
            before, after = text[s - 1 : s], text[e : e + 1]
            if not (before.isalpha() and not before.isascii()) and not (after.isalpha() and not after.isascii()):
                out.append((kind, s, e))
    return out


def spans(text: str | None) -> list[tuple[str, int, int, bool]]:
    """All spans by kind, then start: the base ones, and disguised ones that no base span of their kind covers."""
    if not text:
        return []
    base = base_spans(text)
    out = {(k, a, b): True for k, a, b in base}
    of_kind = {kind: [(a, b) for k, a, b in base if k == kind] for kind in KINDS}
    for kind, a, b in disguised_spans(text):
        # base spans of a kind don't overlap, so only the last one that begins no later may cover this one
        i = bisect.bisect_right(of_kind[kind], a, key=lambda s: s[0])
        if not i or of_kind[kind][i - 1][1] < b:
            out.setdefault((kind, a, b), False)
    return sorted(((k, a, b, base) for (k, a, b), base in out.items()), key=lambda s: (KINDS.index(s[0]), s[1], s[2]))


def spans_column(text: Column | str) -> Column:
    """Spans of each text: kind, start, end and whether the base rules found it."""

    @F.arrow_udf(SPANS)
    def find(texts: pa.Array) -> pa.Array:
        rows, ends = [], [0]
        for t in texts:
            rows += spans(t.as_py())
            ends.append(len(rows))
        cols = list(zip(*rows)) or [(), (), (), ()]
        kinds = (pa.string(), pa.int32(), pa.int32(), pa.bool_())
        flat = pa.StructArray.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], ["kind", "start", "end", "base"])
        return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat)

    return find(text)


def find_spans(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds ``spans``, replacing a column of this name."""
    return docs.withColumn("spans", spans_column(F.col(text)))


def redacted(text: str | None) -> str | None:
    """The text with each range of spans replaced by the kind that it begins with."""
    if not text:
        return text
    out, last = [], 0
    ranges: list[list] = []
    for kind, a, b, _ in sorted(spans(text), key=lambda s: (s[1], -s[2])):
        if ranges and a < ranges[-1][2]:
            ranges[-1][2] = max(b, ranges[-1][2])
        else:
            ranges.append([kind, a, b])
    for kind, a, b in ranges:
        out += [text[last:a], f"<{kind.upper()}>"]
        last = b
    return "".join(out) + text[last:] if ranges else text


def redact(docs: DataFrame, text: str = "text") -> DataFrame:
    """Replaces all spans of ``text``; null stays null."""

    @F.arrow_udf("string")
    def replace(texts: pa.Array) -> pa.Array:
        return pa.array((redacted(t.as_py()) for t in texts), pa.string())

    return docs.withColumn(text, replace(F.col(text)))


def digest(found: DataFrame, key: str = "doc_id") -> DataFrame:
    """One row per document; counts by kind are those of base spans, ``n_added`` counts the rest and ``n_spans`` all."""
    base = F.filter("spans", lambda s: s["base"])
    written = lambda s: F.array_join(F.transform(s, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    of = lambda kind: F.filter("spans", lambda s: s["base"] & (s["kind"] == kind))
    counts = [F.size(of(k)).cast("long").alias(f"n_{k}") for k in KINDS]
    return found.select(key, *counts, F.sha2(written(base).cast("binary"), 256).alias("base_sha256"), written(F.col("spans")).alias("spans"), F.size(F.filter("spans", lambda s: ~s["base"])).cast("long").alias("n_added"), F.size("spans").cast("long").alias("n_spans"))
