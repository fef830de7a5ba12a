from __future__ import annotations

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, code long, component_id string, row_key int, k0 string, score string, size string, taken int, media string, template string, target string, op string"


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls everywhere, empty and very long texts, ties, repeated rows, and columns whose names clash."""
    prose = "The river of the town and the road to the hill is that which it was for on are with be. " * 8
    other = "La casa de la que el en y los se del las un por con no tiene que ver con el mar. " * 8
    more = (7, "x", 1, "a", "b", "c", 3, "d", "e", "f", "g")
    none = (None,) * len(more)
    rows = [
        (1, prose, "en", "a", 5, *more), (2, prose, "en", "a", 5, *more), (2, prose, "en", "a", 5, *more), (3, other, "es", None, None, *none),
        (4, None, None, None, None, *none), (5, "", "en", "b", 0, *more), (6, " \t\n ", "en", "b", 4, *more), (None, "Call +1 (555) 123-4567 now", "en", "b", 1, *none),
        (None, None, None, None, None, *none), (7, prose * 300, "en", "\U0001f600", 9, *more), (8, "ü" * 70_000, "de", "a", 9, *more), (9, "日本語 のテキスト", None, "a", 9, *none),
        (10, "12 34 56", "en", "c", 2, *more), (11, "퟿ ▁ <s> \x00 end", "en", "c", 2, *more),
    ]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)
