"""Words of a text and which of them follow each other; sentences end at a full stop or line feed."""

from __future__ import annotations


def words_of(text: str) -> tuple[list[int], list[str]]:
    """Numbers and names of the distinct words, in order."""
    words = sorted(set(text.lower().replace(".", " ").split()))
    return list(range(len(words))), words


def follow_pairs(text: str) -> tuple[list[int], list[int]]:
    """Lower and higher number of each two different words that follow each other inside a sentence."""
    at = {w: i for i, w in enumerate(words_of(text)[1])}
    pairs: set[tuple[int, int]] = set()
    for sentence in text.lower().replace("\n", ".").split("."):
        ids = [at[w] for w in sentence.split()]
        pairs.update(zip(ids, ids[1:]))
    ends = list({(a, b) if a < b else (b, a) for a, b in pairs if a != b})
    return [a for a, _ in ends], [b for _, b in ends]
