"""Parameters of an index and the settings used for the given scale factors."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class IndexParams:
    """df_max splits selective from broad keys; f_very drops very frequent terms; keys have up to
    s_max terms inside ``window`` positions."""

    df_max: int = 8
    f_very: int = 1_200
    f_rare: int = 12
    window: int = 20
    s_max: int | None = 3
    n_peers: int = 28
    docs_per_peer: int = 35
    truncate_by: str = "bm25"  # bm25, tf, doc_id
    k1: float = 1.2
    b: float = 0.75

    def __post_init__(self):
        if self.df_max < 1 or self.window < 1 or (self.s_max is not None and self.s_max < 1):
            raise ValueError("df_max, window and s_max must be at least 1")

    def but(self, **changes) -> IndexParams:
        return replace(self, **changes)


#: A term is very frequent if it makes up more than this share of all occurrences: 321 terms at most, whatever the size.
VERY_SHARE = 0.003113
OTHER_DF_MAX = {4: 5, 8: 10, 40: 50}


def per_peer(docs: int, n_peers: int) -> int:
    """Documents of a peer: an equal share of the collection; what is over goes to the last peer."""
    return max(docs // n_peers, 1)


def params_from(docs: int, occurrences: int) -> IndexParams:
    """Settings of a collection of so many documents and words; nothing else about it counts.

    df_max grows with the documents to the power of 0.7: 4, 8 and 40 for 200, 1,000 and 10,000 of them, 4 at least.
    """
    p = IndexParams(df_max=max(4, round(8 * (docs / 1_000) ** 0.7)), f_very=max(1, int(VERY_SHARE * occurrences)))
    return p.but(docs_per_peer=per_peer(docs, p.n_peers))
