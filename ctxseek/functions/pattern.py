"""Context patterns and queries: which positions of words and a thing belong together."""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Pattern:
    """Order and window of a tuple of word positions and one thing's position.

    window: words that the whole tuple may span (None: the whole document); span_rule "exclusive"
    bounds the largest less the smallest position by window - 1, "inclusive" by window. slot: how many
    words stand before the thing in an ordered pattern (None: all). phrases: sizes of runs of words that
    must be adjacent.
    """

    ordered: bool = True
    window: int | None = 20
    slot: int | None = None
    span_rule: str = "exclusive"
    phrases: tuple[int, ...] = ()

    @property
    def widest(self) -> int | None:
        return None if self.window is None else self.window - (self.span_rule == "exclusive")

    def reach(self) -> int | None:
        """The largest distance between a word and the thing that the pattern admits; None: unbounded."""
        return self.widest

    def _chain(self, words: list[Column], thing: Column) -> list[Column]:
        at = len(words) if self.slot is None else self.slot
        return [*words[:at], thing, *words[at:]]

    def span(self, words: list[Column], thing: Column) -> Column:
        """The largest less the smallest position of a tuple."""
        if not words:
            return F.lit(0)
        if self.ordered:
            chain = self._chain(words, thing)
            return chain[-1] - chain[0]
        return F.greatest(*words, thing) - F.least(*words, thing)

    def condition(self, words: list[Column], thing: Column, terms: tuple[str, ...] = (), same: Callable | None = None) -> Column:
        """Whether positions in one document match; equal words are held in order, so no set counts twice.

        same: tells of two slots as a Column whether their words are equal, where a batch has many queries' words.
        """
        ok = F.lit(True)
        if self.ordered:
            chain = self._chain(words, thing)
            for a, b in zip(chain, chain[1:]):
                ok = ok & (a < b)
        else:
            for i, a in enumerate(words):
                ok = ok & (a != thing)
                for j in range(i + 1, len(words)):
                    if same is not None:
                        ok = ok & (a != words[j]) & (~same(i, j) | (a < words[j]))
                    else:
                        ok = ok & ((a < words[j]) if terms and terms[i] == terms[j] else (a != words[j]))
        i = 0
        for size in self.phrases:
            for j in range(i + 1, i + size):
                ok = ok & (words[j] == words[j - 1] + 1)
            i += size
        if self.widest is not None and words:
            ok = ok & (self.span(words, thing) <= self.widest)
        return ok

    def near(self, word: Column, thing: Column, index: int, n_words: int) -> Column:
        """What one word alone must satisfy: pushed below the joins to drop rows early."""
        ok = F.lit(True)
        at = n_words if self.slot is None else self.slot
        if self.ordered:
            ok = (word < thing) if index < at else (word > thing)
            if self.widest is not None:
                ok = ok & (((thing - word) if index < at else (word - thing)) <= self.widest)
        elif self.widest is not None:
            ok = (word != thing) & (F.abs(word - thing) <= self.widest)
        return ok


@dataclass(frozen=True)
class Query:
    """A pattern, its words and the type sought, with how tuples are scored and folded."""

    terms: tuple[str, ...]
    etype: str
    pattern: Pattern = field(default_factory=Pattern)
    local: str = "hit"
    agg: str = "sum"
    unit: str = "tuple"
    min_conf: float | None = None
    without: tuple[str, ...] = ()

    def using(self, **changes) -> Query:
        return replace(self, **changes)


_FORM = re.compile(r"\s*(ow|uw|doc)(\d*)\s*\(([^()]*)\)\s*\Z")


def parse_query(text: str, types: set[str] | None = None) -> Query:
    """``ow20(of the #phone)``, ``uw10("new york" #city)``, ``doc(word #type)``; a minus sign bars a word.

    The type may stand anywhere among the words; quoted words must be adjacent. Raises ValueError for
    an unknown form or type, no type or several, or a window that can't hold the words.
    """
    m = _FORM.match(text)
    if not m:
        raise ValueError(f"not a query: {text!r}")
    kind, width, body = m.groups()
    if (kind == "doc") == bool(width):
        raise ValueError("a window needs a width, and a whole document has none")
    words: list[str] = []
    barred: list[str] = []
    sizes: list[int] = []
    etype, slot = None, None
    for quoted, plain in re.findall(r'"([^"]*)"|(\S+)', body):
        if plain.startswith("#"):
            if etype:
                raise ValueError("one type only")
            etype, slot = plain[1:], len(words)
        elif plain.startswith("-") and len(plain) > 1:
            barred.append(plain[1:].lower())
        else:
            run = quoted.lower().split() if quoted else [plain.lower()]
            words += run
            sizes.append(len(run))
    if not etype:
        raise ValueError("no type sought")
    if types is not None and etype not in types:
        raise ValueError(f"unknown type {etype!r}")
    window = int(width) if width else None
    if window is not None and window < len(words) + 1:
        raise ValueError("the window can't hold the words and the thing")
    phrases = tuple(sizes) if any(s > 1 for s in sizes) else ()
    pattern = Pattern(kind == "ow", window, None if slot == len(words) else slot, phrases=phrases)
    return Query(tuple(words), etype, pattern, without=tuple(barred))
