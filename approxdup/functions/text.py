"""Names, keys and field normalisation as column expressions (no Python on the executors)."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

# Accented letters and their plain forms, position by position.
ACCENTED = "áàâäãåÁÀÂÄÃÅéèêëÉÈÊËíìîïÍÌÎÏóòôöõÓÒÔÖÕúùûüÚÙÛÜñÑçÇ"
PLAIN = "aaaaaaAAAAAAeeeeEEEEiiiiIIIIoooooOOOOOuuuuUUUUnNcC"
NOT_CONSONANT = "[^B-DF-HJ-NP-TV-Z]"


def fold(c: Column) -> Column:
    """Plain Latin letters; sharp s becomes ``ss`` before any change of case."""
    return F.replace(F.translate(c, ACCENTED, PLAIN), F.lit("ß"), F.lit("ss"))


def normalize_text(c: Column, folded: bool = True) -> Column:
    """Lower case, punctuation to blanks, single blanks, trimmed; null stays null."""
    c = fold(c) if folded else c
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(c), r"[^\p{L}\p{N}]+", " "), " +", " "))


@dataclass(frozen=True)
class NameRules:
    hyphens: bool = False
    """Hyphenated given names give an initial for each part (J.-P.)."""
    suffixes: tuple[str, ...] = ()
    """Words such as Jr or III that stay behind the last name."""
    particles: tuple[str, ...] = ()
    """Words such as van or de that belong to the last name."""
    last_first: bool = False
    """``Last, First`` is turned round."""
    drop_digits: bool = False
    """Digits that tell namesakes apart are dropped."""


def standardize_author(name: Column, rules: NameRules = NameRules()) -> Column:
    """Given names become initials with a period, the last name stays; null stays null."""
    c = F.trim(F.regexp_replace(name, r"\s+", " "))
    if rules.drop_digits:
        c = F.trim(F.regexp_replace(c, r"\s+\d+$", ""))
    if rules.last_first:
        c = F.when(c.contains(","), F.trim(F.concat_ws(" ", F.trim(F.substring_index(c, ",", -1)), F.trim(F.substring_index(c, ",", 1))))).otherwise(c)
    parts = F.filter(F.split(c, " "), lambda t: t != "")

    def short(t: Column) -> Column:
        plain = F.concat(F.substring(t, 1, 1), F.lit("."))
        if not rules.hyphens:
            return plain
        return F.concat_ws("-", F.transform(F.split(t, "-"), lambda p: F.concat(F.substring(p, 1, 1), F.lit("."))))

    given = F.lit(0)
    # the last name takes its suffix and its particles with it
    tail = F.lit(1)
    if rules.suffixes:
        lowered = F.lower(F.regexp_replace(F.element_at(parts, -1), r"\.$", ""))
        tail = F.when((F.size(parts) > 2) & lowered.isin(*[s.lower() for s in rules.suffixes]), F.lit(2)).otherwise(F.lit(1))
    given = F.greatest(F.size(parts) - tail, F.lit(0))
    head = F.slice(parts, F.lit(1), given)
    rest = F.slice(parts, given + 1, F.greatest(F.size(parts) - given, F.lit(0)))
    is_particle = (lambda t: F.lower(t).isin(*rules.particles)) if rules.particles else (lambda t: F.lit(False))
    out = F.concat(F.transform(head, lambda t: F.when(is_particle(t), t).otherwise(short(t))), rest)
    return F.when(name.isNotNull(), F.array_join(out, " "))


def standardize_authors(names: Column, rules: NameRules = NameRules()) -> Column:
    return F.transform(names, lambda n: standardize_author(n, rules))


def last_name(author: Column) -> Column:
    return F.substring_index(F.trim(author), " ", -1)


def consonants(word: Column, n: int = 3) -> Column:
    return F.substring(F.regexp_replace(F.upper(fold(word)), NOT_CONSONANT, ""), 1, n)


def consonant_key(author: Column, n: int = 3) -> Column:
    """First consonants of the last name, then the first initial; empty without an author."""
    c = F.concat(consonants(last_name(author), n), F.upper(fold(F.substring(F.trim(author), 1, 1))))
    return F.coalesce(c, F.lit(""))


@dataclass(frozen=True)
class Part:
    column: str
    op: str = "prefix"
    """prefix | whole | digits | reversed | consonants | author (needs ``index``) | year2"""
    n: int = 3
    index: int = 1


@dataclass(frozen=True)
class KeySpec:
    parts: tuple[Part, ...] = field(default_factory=lambda: (Part("authors", "author", 3, 1), Part("authors", "author", 3, 2), Part("year", "year2")))
    pad: int | None = None
    wrap_at: int | None = None

    @staticmethod
    def default() -> "KeySpec":
        return KeySpec()


def part_column(p: Part) -> Column:
    c = F.col(p.column)
    if p.op == "author":
        return consonant_key(F.try_element_at(c, F.lit(p.index)), p.n)
    if p.op == "year2":
        return F.coalesce(F.lpad((c % 100).cast("string"), 2, "0"), F.lit(""))
    c = F.array_join(c, " ") if p.column in ("authors", "authors_std") else c.cast("string")
    c = F.coalesce(c, F.lit(""))
    folded = F.regexp_replace(F.upper(fold(c)), "[^A-Z0-9]", "")
    return {
        "prefix": lambda: F.substring(folded, 1, p.n),
        "whole": lambda: folded,
        "digits": lambda: F.substring(F.regexp_replace(c, "[^0-9]", ""), 1, p.n),
        "reversed": lambda: F.substring(F.reverse(folded), 1, p.n),
        "consonants": lambda: consonants(c, p.n),
    }[p.op]()


def key_column(spec: KeySpec = KeySpec()) -> Column:
    """The sort key: its parts one after another; what is missing is empty, or padded with ``_``."""
    cols = [part_column(p) for p in spec.parts]
    if spec.pad:
        cols = [F.rpad(c, spec.pad, "_") for c in cols]
    key = F.concat(*cols)
    if spec.wrap_at:
        k = spec.wrap_at
        key = F.when(F.length(key) > k, F.concat(F.substring(key, 1, k), F.lit(" "), F.substring(key, k + 1, 10_000))).otherwise(key)
    return key
