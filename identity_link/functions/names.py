"""Name normalisation and the containment types, as column expressions inside generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

EXACT, ALL, SOME, NONE = range(4)
KINDS = {"E": EXACT, "A": ALL, "S": SOME}


def normalise(name: Column, case_sensitive: bool = False) -> Column:
    """Trimmed, blanks collapsed, lower case unless ``case_sensitive``; null stays null."""
    text = F.trim(F.regexp_replace(name, r"\s+", " "))
    return text if case_sensitive else F.lower(text)


def word_set(normalised: Column) -> Column:
    """Distinct non-empty words; null gives no words."""
    return F.coalesce(F.filter(F.array_distinct(F.split(normalised, " ")), lambda w: w != ""), F.array().cast("array<string>"))


def squash(normalised: Column) -> Column:
    return F.replace(normalised, F.lit(" "), F.lit(""))


def is_exact(query: Column, name: Column) -> Column:
    return F.coalesce(query == name, F.lit(False))


def contains_all(words: Column, name: Column) -> Column:
    return F.coalesce((F.size(words) > 0) & F.forall(words, lambda w: F.contains(name, w)), F.lit(False))


def contains_some(words: Column, name: Column) -> Column:
    return F.coalesce(F.exists(words, lambda w: F.contains(name, w)), F.lit(False))


def containment_type(query: Column, words: Column, name: Column) -> Column:
    """The strictest type: 0 equal, 1 all words inside, 2 some word inside, 3 none."""
    return F.when(is_exact(query, name), EXACT).when(contains_all(words, name), ALL).when(contains_some(words, name), SOME).otherwise(NONE)


def id_type(query: Column, words: Column, handle: Column, exact: str = "squash") -> Column:
    """As ``containment_type`` on an ID; ``squash`` compares without blanks, ``literal`` as it stands."""
    if exact not in ("squash", "literal"):
        raise ValueError(exact)
    return containment_type(squash(query) if exact == "squash" else query, words, handle)


def damp(count: Column) -> Column:
    """log(x + 1): counts follow a power law."""
    return F.log1p(count.cast("double"))


def fold_accents(text: Column) -> Column:
    plain, accented = "aaaaaceeeeiiiinooooouuuuyy", "àáâãäçèéêëìíîïñòóôõöùúûüýÿ"
    return F.translate(text, accented, plain)
