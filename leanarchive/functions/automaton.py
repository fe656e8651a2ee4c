"""Many literal patterns in one pass over each text: an automaton in Arrow batches, plain search where its library is missing."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

try:
    import ahocorasick
except ImportError:
    ahocorasick = None


def matches(text: Column, patterns: Sequence[str]) -> Column:
    """Sorted numbers of the patterns that a text contains; null texts contain none, empty patterns match nothing."""
    wanted = list(patterns)

    @F.pandas_udf("array<int>")
    def found(texts: pd.Series) -> pd.Series:
        if ahocorasick is None:
            return texts.map(lambda t: [i for i, p in enumerate(wanted) if p and t is not None and p in t])
        machine = ahocorasick.Automaton()
        for i, p in enumerate(wanted):
            if p:
                machine.add_word(p, [*machine.get(p, []), i])
        if not len(machine):
            return texts.map(lambda t: [])
        machine.make_automaton()
        return texts.map(lambda t: sorted({i for _, own in machine.iter(t) for i in own}) if t is not None else [])

    return found(text)
