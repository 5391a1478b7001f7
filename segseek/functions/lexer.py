"""Terms of descriptions and features of contents, as one regular expression each.

The patterns of TYPES do not look around, so Java's and RE2's engines agree on them and they serve the SQL twins too. What Spark
runs finds the same lexemes with less backtracking: see scanner().
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from segseek.functions import porter

#: Feature types, longest form first; a lexeme has the first type that matches all of it.
TYPES = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:[.][A-Za-z0-9-]+)+",
    "date": r"[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{1,2}/[0-9]{1,2}/[0-9]{2,4}",
    "time": r"[0-9]{1,2}:[0-9]{2}(?::[0-9]{2})?",
    "phone": r"[+][0-9][0-9() -]{7,}[0-9]",
    "float": r"[0-9]+[.][0-9]+",
    "special_word": r"[A-Za-z]+[0-9][A-Za-z0-9]*|[0-9]+[A-Za-z][A-Za-z0-9]*",
    "integer": r"[0-9]+",
    "word": r"[A-Za-z]+",
    "special_char": r"[^ \t\n\rA-Za-z0-9]",
}
UNICODE = {"word": r"\p{L}+", "special_char": r"[^ \t\n\r\p{L}0-9]"}
#: Types that keep their value as a feature; the others count by type (unless value_mode is 'literal').
VALUED = ("word", "special_word", "special_char")
STOP_WORDS = ("a", "an", "and", "are", "as", "at", "be", "by", "for", "from", "in", "is", "it", "of", "on", "or", "that", "the", "this", "to", "was", "with")
#: (ending, replacement) of the small stemmer, tried in turn on words of four letters or more.
SUFFIXES = (("(.{2,})ies$", "y"), ("(.{2,})(?:sses)$", "ss"), ("(.{3,})ing$", ""), ("(.{3,})ed$", ""), ("(.{2,}[^s])s$", ""))


def pattern(alphabet: str = "ascii", types: tuple[str, ...] = tuple(TYPES)) -> str:
    table = {**TYPES, **(UNICODE if alphabet == "unicode" else {})}
    return "|".join(f"(?:{table[t]})" for t in TYPES if t in types)


def scanner(alphabet: str = "ascii", types: tuple[str, ...] = tuple(TYPES)) -> str:
    """pattern() for Java. A run of letters before anything that can't go on as an address or a mixed word is a word at once,
    and runs are possessive where what follows them can't be in them."""
    table = {**TYPES, **(UNICODE if alphabet == "unicode" else {})}
    table["email"] = table["email"].replace("%+-]+@", "%+-]++@").replace("A-Za-z0-9-]+)+", "A-Za-z0-9-]++)+")
    table["special_word"] = "[A-Za-z]++[0-9][A-Za-z0-9]*+|[0-9]++[A-Za-z][A-Za-z0-9]*+"
    plain = [r"(?:[A-Za-z]++(?![A-Za-z0-9._%+@-]))"] if alphabet == "ascii" and "word" in types else []
    return "|".join([*plain, *(f"(?:{table[t]})" for t in TYPES if t in types)])


def lexemes(text: Column, alphabet: str = "ascii", types: tuple[str, ...] = tuple(TYPES)) -> Column:
    """ARRAY<STRING> of a text's lexemes, with repeats; null for a null text."""
    return F.regexp_extract_all(text, F.lit(scanner(alphabet, types)), 0)


def typed(x: Column, value_mode: str = "typed", alphabet: str = "ascii") -> tuple[Column, Column]:
    """(ftype, feature) of a lexeme. No lexeme has two types, so its first character and what it contains tell the type; only
    letters beyond ASCII need the patterns."""
    if value_mode not in ("typed", "literal"):
        raise ValueError(f"no value mode {value_mode!r}")
    has = lambda c: x.contains(c)
    letter, digit = ((x >= "A") & (x < "[")) | ((x >= "a") & (x < "{")), (x >= "0") & (x < ":")
    of_digits = (
        F.when(has(":"), "time").when(has("/") | has("-"), "date").when(has("."), "float").when(x.rlike("[A-Za-z]"), "special_word").otherwise("integer")
    )
    of_letters = F.when(x.rlike("[0-9]"), "special_word").otherwise("word")
    kind = (
        F.when((F.length(x) > 1) & has("@"), "email").when(letter, of_letters).when(digit, of_digits).when((x >= "+") & (x < ",") & (F.length(x) > 1), "phone")
        .otherwise(F.when(x.rlike(f"^{UNICODE['word']}$"), "word").otherwise("special_char") if alphabet == "unicode" else "special_char")
    )
    value = F.lower(x) if value_mode == "literal" else F.when(kind.isin(*VALUED), F.lower(x)).otherwise(F.concat(F.lit("<"), kind, F.lit(">")))
    return kind, value


def features(text: Column, value_mode: str = "typed", alphabet: str = "ascii", types: tuple[str, ...] = tuple(TYPES)) -> Column:
    """ARRAY<STRUCT<ftype, feature>> of a text, with repeats. Tables of counts type each distinct lexeme once instead: see
    clskb.counts()."""

    def pair(x: Column) -> Column:
        kind, value = typed(x, value_mode, alphabet)
        return F.struct(kind.alias("ftype"), value.alias("feature"))

    return F.transform(lexemes(text, alphabet, types), pair)


def features_sql(text: str) -> str:
    """DuckDB text of a list of structs like features() with its defaults."""
    kind = "CASE " + " ".join(f"WHEN regexp_full_match(x, '{p}') THEN '{t}'" for t, p in TYPES.items()) + " END"
    return (
        f"list_transform(list_transform(regexp_extract_all({text}, '{pattern()}'), lambda x: {{'x': x, 'k': {kind}}}), lambda y: "
        f"{{'ftype': y.k, 'feature': CASE WHEN y.k IN {VALUED} THEN lower(y.x) ELSE '<' || y.k || '>' END}})"
    )


STEMMERS = ("suffix", "porter", "none")


def stemmed(word: Column, kind: str = "suffix") -> Column:
    if kind not in STEMMERS:
        raise ValueError(f"no stemmer {kind!r}: {STEMMERS}")
    if kind == "suffix":
        for ending, new in SUFFIXES:
            word = F.regexp_replace(word, "^" + ending, "$1" + new)
    return porter.apply(word) if kind == "porter" else word


def raw_terms(text: Column, stop: bool = True) -> Column:
    words = F.regexp_extract_all(F.lower(text), F.lit("[a-z]++"), 0)
    return F.filter(words, lambda x: ~x.isin(*STOP_WORDS)) if stop else words


def nav_terms(text: Column, stem: str = "suffix", stop: bool = True) -> Column:
    """Terms of a description, with repeats: words of letters, without stop words, stemmed."""
    if stem not in STEMMERS:
        raise ValueError(f"no stemmer {stem!r}: {STEMMERS}")
    words = raw_terms(text, stop)
    if stem == "porter":
        return porter.apply_all(words)
    return F.transform(words, lambda x: stemmed(x, stem)) if stem != "none" else words


def nav_terms_sql(text: str, stem: bool = True) -> str:
    x = "x"
    for ending, new in SUFFIXES if stem else ():
        x = f"regexp_replace({x}, '^{ending}', '\\1{new}')"
    return f"list_transform(list_filter(regexp_extract_all(lower({text}), '[a-z]+'), lambda x: x NOT IN {STOP_WORDS}), lambda x: {x})"
