"""Parameters of mining and of queries."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class MiningConfig:
    """How phrases are cut from texts and which of them enter the dictionary.

    ``within`` is "text" for n-grams over the whole text and "line" for n-grams that stay in a line.
    ``count`` says whether frequencies are documents ("df") or occurrences ("tf").
    """

    min_df: int = 5
    min_len: int = 2
    max_len: int = 5
    max_bytes: int = 50
    stopwords: tuple[str, ...] = ()
    within: str = "text"
    count: str = "df"


#: A list entry of the published layout: a four-byte phrase ID and an eight-byte probability.
ENTRY_BYTES = 12
#: Words of a query, results wanted.
DEFAULT_K = 5
