"""Which of the counting scans to use."""

from __future__ import annotations

STRATEGIES = ("auto", "blocks", "combinations", "occurrence", "bitmap", "trie")


def choose(k: int, n_candidates: int, strategy: str = "auto") -> str:
    """Blocks for pairs and occurrence at deeper levels, unless the user asks for another way.

    Blocks keep the pairs that occur within a task: 102,239 documents with 37,650 promising
    words hold 7.2 * 10^9, of which the other ways write or send the sums.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"unknown strategy {strategy}")
    if strategy in ("bitmap", "trie"):
        return strategy
    if k == 2:
        return "blocks" if strategy == "auto" else strategy
    return "occurrence"
