"""Brute-force forms that several test modules share."""

from .test_duplicates import WORD, brute_components, brute_repeats
from .test_other_operators import brute_hits

__all__ = ["brute_components", "brute_hits", "brute_kept"]


def brute_kept(docs):
    """Texts after repeated windows are cut: None where nothing is left, the text itself where nothing goes."""
    first, out = {}, {}
    for i in sorted(docs):
        w = WORD.findall(docs[i] or "")
        gone = [False] * len(w)
        for k in range(len(w) - 12):
            if first.setdefault(tuple(w[k : k + 13]), i) < i:
                gone[k : k + 13] = [True] * 13
        out[i] = docs[i] if not any(gone) else None if all(gone) else " ".join(x for x, g in zip(w, gone) if not g)
    assert {i: x[1] for i, x in brute_repeats(list(docs.items())).items()}
    return out
