"""The second phase: the whole pattern, with texts and values, on candidate documents (or on all, as a baseline)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from arbordex.operators import twig
from arbordex.operators.postings import SID, words_of
from arbordex.plans.pattern import Node, flatten


def text_pred(kind: str, arg: str, text: Column | None = None) -> Column:
    """A test of an element's own text: word, phrase, equals, prefix, regex or like."""
    text = F.col("text") if text is None else text
    return {
        "word": lambda: F.array_contains(words_of(text), arg.lower()), "phrase": lambda: F.contains(F.lower(text), F.lit(arg.lower())), "equals": lambda: text == arg,
        "prefix": lambda: F.startswith(text, F.lit(arg)), "regex": lambda: text.rlike(arg), "like": lambda: text.like(arg),
    }[kind]()


def lists_from(pattern: Node, elements: DataFrame) -> dict[int, DataFrame]:
    out = {}
    for f in flatten(pattern):
        if f.kind == "W":
            rows = elements.where(F.coalesce(text_pred("word", f.term), F.lit(False)))
        else:
            rows = elements if f.term == "*" else elements.where(F.col("label") == f.term)
            if f.value is not None:
                rows = rows.where(text_pred("equals", f.value))
        out[f.n] = rows.select(*SID)
    return out


def finish(pattern: Node, candidates: DataFrame, elements: DataFrame, method: str = "reduced") -> DataFrame:
    """Exact answers within the candidate documents; only those are read on."""
    return scan_all(pattern, elements.join(candidates.select("p", "d"), ["p", "d"], "left_semi"), method)


def scan_all(pattern: Node, elements: DataFrame, method: str = "reduced") -> DataFrame:
    return twig.match(pattern, lists_from(pattern, elements), method)
