"""Affix automata: built from a list, minimised, walked."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Automaton:
    """Deterministic automaton over characters; state 0 starts."""

    edges: dict[tuple[int, str], int]
    accepting: frozenset[int]

    @property
    def states(self) -> int:
        return 1 + len(set(self.edges.values()) - {0})

    def accepts(self, word: str) -> bool:
        at: int | None = 0
        for ch in word:
            at = self.edges.get((at, ch))
            if at is None:
                return False
        return at in self.accepting

    def walk(self, word: str) -> list[int]:
        """Lengths at which an affix ends while walking ``word`` from its start."""
        at, out = 0, []
        for i, ch in enumerate(word, 1):
            if (to := self.edges.get((at, ch))) is None:
                break
            at = to
            if at in self.accepting:
                out.append(i)
        return out


def build(texts: list[str], backward: bool = False, minimal: bool = True) -> Automaton:
    """Automaton of exactly ``texts``; ``backward`` reads them from the end (suffixes)."""
    trie: list[dict[str, int]] = [{}]
    final: set[int] = set()
    for text in sorted(set(texts)):
        at = 0
        for ch in reversed(text) if backward else text:
            if ch not in trie[at]:
                trie[at][ch] = len(trie)
                trie.append({})
            at = trie[at][ch]
        final.add(at)
    name = list(range(len(trie)))
    if minimal:  # states with the same future are one; children have larger numbers than their parents
        seen: dict[tuple, int] = {}
        for s in range(len(trie) - 1, -1, -1):
            future = (s in final, tuple(sorted((c, name[t]) for c, t in trie[s].items())))
            name[s] = seen.setdefault(future, s)
    order: dict[int, int] = {name[0]: 0}
    edges: dict[tuple[int, str], int] = {}
    todo = [name[0]]
    for s in todo:
        for c, t in sorted(trie[s].items()):
            t = name[t]
            if t not in order:
                order[t] = len(order)
                todo.append(t)
            edges[order[s], c] = order[t]
    return Automaton(edges, frozenset(order[name[s]] for s in final if name[s] in order))


def of_pack(pack, side: str, minimal: bool = True) -> Automaton:
    return build([a.text for a in pack.affixes if a.side == side], backward=side == "suffix", minimal=minimal)


def edge_table(spark: SparkSession, packs: dict, minimal: bool = True) -> DataFrame:
    """(lang, side, src, ch, dst, accepting): the automata as a relation."""
    return relation(spark, {(lang, side): [a.text for a in pack.affixes if a.side == side] for lang, pack in packs.items() for side in ("prefix", "suffix")}, minimal)


def relation(spark: SparkSession, texts: dict[tuple[str, str], list[str]], minimal: bool = True) -> DataFrame:
    """The same for lists of affixes by (lang, side)."""
    rows = []
    for (lang, side), held in texts.items():
        a = build(held, side == "suffix", minimal)
        rows += [(lang, side, s, c, t, t in a.accepting) for (s, c), t in sorted(a.edges.items())]
    return spark.createDataFrame(rows, "lang string, side string, src int, ch string, dst int, accepting boolean")
