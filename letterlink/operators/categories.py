"""Why a dictionary misses a word: rules on its letters that stand for a reader's judgement."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The alphabet whose letters may be drawn out, and western smileys.
DRAWN_OUT = "(" + "|".join(c * 3 for c in "abcdefghijklmnopqrstuvwxyzàáâäçèéêëíîïñóôöùúûüß") + ")"
SMILEY = r"^[:;=8][-o*]?[)(DPp/|]+$"
CAPS, LOWER = "A-ZÀ-Þ", "a-zà-ÿ"


def category(token: Column, unit: Column, pos: Column) -> Column:
    """One of seven kinds of undefined words."""
    return (
        F.when(token.rlike(SMILEY), "smileys")
        .when(token.rlike("^[^A-Za-zÀ-ÿ0-9]+$"), "termination marks")
        .when(F.lower(unit).rlike(DRAWN_OUT), "letter additions")
        .when(unit.rlike(f"^[{CAPS}]{{2,}}$") | unit.rlike(f"[{LOWER}][{CAPS}]"), "representation changes")
        .when(unit.rlike(f"^[{CAPS}][{LOWER}]+$") & (pos > 1), "proper nouns")
        .when(unit.rlike(f"^[{CAPS}]?[{LOWER}]+$"), "new words")
        .otherwise("etc.")
    )


def representation_change(unit: Column, lower_known: Column) -> Column:
    """One of four kinds of changes of a word's representation."""
    caps, mixed = unit.rlike(f"^[{CAPS}]{{2,}}$"), unit.rlike(f"[{LOWER}][{CAPS}]")
    return F.when(caps & lower_known, "term changes").when(caps, "other script").when(mixed & ~lower_known, "change and other script").otherwise("etc.")


def failure(token: Column, pos: Column, lower_known: Column, repeats: Column) -> Column:
    """One of ten kinds of words that the parser cuts wrongly, by letter."""
    return (
        F.when(token.rlike("[A-Za-zÀ-ÿ]") & token.rlike("[@_#$%&*/|0-9]"), "A")
        .when(token.rlike("[0-9]"), "B")
        .when(token.rlike(f"[{LOWER}][{CAPS}]"), "F")
        .when(token.rlike(f"[{CAPS}]{{2,}}") | F.lower(token).rlike(DRAWN_OUT), "H")
        .when(token.rlike("[!?.]{2,}$"), "I")
        .when(repeats >= 3, "E")
        .when(token.rlike(f"^[{CAPS}]") & (pos > 1), "C")
        .when(token.rlike("[à-ÿÀ-Þ]"), "G")
        .when(~lower_known, "D")
        .otherwise("J")
    )
