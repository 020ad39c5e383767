"""Operator 6: quality rules as a short-circuit cascade."""

from __future__ import annotations

import re
import time
from collections import Counter
from collections.abc import Callable
from functools import cached_property

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from featshard.llm.common import map_texts

_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_SYMBOL = re.compile(r"[#*$%&|<>]")


class Measures:
    """What the rules look at, each measured at most once per text and only when asked for."""

    def __init__(self, text: str | None):
        self.text = text or ""

    @cached_property
    def words(self) -> list[str]:
        return _WORD.findall(self.text)

    @cached_property
    def n_words(self) -> int:
        return len(self.words)

    @cached_property
    def word_chars(self) -> int:
        return sum(map(len, self.words))

    @cached_property
    def n_symbols(self) -> int:
        return len(_SYMBOL.findall(self.text))

    @cached_property
    def lines(self) -> list[str]:
        return [x for x in self.text.split("\n") if _WORD.search(x)]

    @cached_property
    def n_dup_lines(self) -> int:
        return len(self.lines) - len(set(self.lines))

    @cached_property
    def n_repeat_words(self) -> int:
        w = self.words
        windows = list(zip(w, w[1:], w[2:]))
        seen = Counter(windows)
        if len(seen) == len(windows):
            return 0
        total, end = 0, 0
        for i, x in enumerate(windows):
            if seen[x] > 1:
                total += i + 3 - max(i, end)
                end = i + 3
        return total


#: name -> True if the text is rejected. A text without words is rejected by too_short alone.
RULES: dict[str, Callable[[Measures], bool]] = {
    "too_short": lambda m: m.n_words < 50,
    "repeated_windows": lambda m: 100 * m.n_repeat_words > 50 * m.n_words,
    "symbols": lambda m: 10 * m.n_symbols > m.n_words,
    "repeated_lines": lambda m: 100 * m.n_dup_lines > 40 * len(m.lines),
    "word_length": lambda m: m.n_words > 0 and not 2 * m.n_words <= m.word_chars <= 16 * m.n_words,
}
BASE_RULES = ("too_short", "repeated_windows")


def order_rules(texts: list[str | None], rules: dict[str, Callable[[Measures], bool]] | None = None) -> list[str]:
    """Rules by rejections per second on the sample, best first. A rule's cost is its time on
    texts not measured before; ties and an empty sample keep the order given."""
    rules = RULES if rules is None else rules
    rate = {}
    for name, rule in rules.items():
        start = time.perf_counter()
        rejected = sum(rule(Measures(t)) for t in texts)
        rate[name] = rejected / max(time.perf_counter() - start, 1e-9)
    return sorted(rules, key=lambda n: -rate[n])


def first_rejection(m: Measures, order: list[str], rules: dict[str, Callable[[Measures], bool]] | None = None) -> str | None:
    rules = RULES if rules is None else rules
    return next((name for name in order if rules[name](m)), None)


def learn_order(docs: DataFrame, text: str = "text", sample_rows: int = 256) -> list[str]:
    """The cascade's order from at most ``sample_rows`` texts. The order decides only how soon a
    text is rejected, never whether."""
    return order_rules([r[0] for r in docs.select(text).limit(sample_rows).collect()])


def apply_cascade(docs: DataFrame, order: list[str], text: str = "text") -> DataFrame:
    """The documents that no rule rejects, with all their columns; a text's rules stop at the
    first rejection. Null and empty texts are rejected (too short); repeated rows are judged alike."""

    @F.pandas_udf("boolean")
    def passes(texts: pd.Series) -> pd.Series:
        return pd.Series([first_rejection(Measures(t), order) is None for t in texts], dtype=bool)

    return docs.where(passes(F.col(text)))


def judge(docs: DataFrame, order: list[str], text: str = "text") -> DataFrame:
    """Per row: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
    kept, rejected_by (the rule at which the cascade stopped, or null). Null text: no words,
    base_failed. One pass, no shuffle; null doc_id stays null, repeated rows stay repeated."""
    rest = [n for n in order if n not in BASE_RULES]

    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "rejected_by"]

    def run(texts: list[str | None]) -> dict[str, list]:
        rows = []
        for t in texts:
            m = Measures(t)
            base = any(RULES[n](m) for n in BASE_RULES)
            by = first_rejection(m, order if base else rest)
            rows.append((m.n_words, m.word_chars, m.n_symbols, m.n_dup_lines, m.n_repeat_words, base, by is None, by))
        return dict(zip(names, map(list, zip(*rows)) if rows else [[]] * len(names)))

    kinds = ["long"] * 5 + ["boolean", "boolean", "string"]
    return map_texts(docs, text, run, ", ".join(map(" ".join, zip(names, kinds))))
