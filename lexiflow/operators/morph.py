"""Morphological analysis: affix stripping under tag contracts, with letter repair."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.operators import fsa
from lexiflow.packs.schemas import ZWNJ, Affix, LanguagePack, Rule
from lexiflow.plans import matched


@dataclass(frozen=True)
class Analysis:
    stem: str
    stem_tag: str
    prefixes: tuple[str, ...]
    suffixes: tuple[str, ...]
    tag: str


class Analyser:
    """All analyses of a word against a pack's lexicon.

    ``mode`` is ``chain`` (each affix must accept what the inner form yields),
    ``union`` (the stem must have one of all tags that any stripped affix expects)
    or ``unchecked``.
    """

    def __init__(self, pack: LanguagePack, mode: str = "chain", depth: int = 4):
        self.pack, self.mode, self.depth = pack, mode, depth
        self.by_text: dict[tuple[str, str], list[Affix]] = {}
        for a in pack.affixes:
            self.by_text.setdefault((a.side, a.text), []).append(a)
        self.front, self.back = fsa.of_pack(pack, "prefix"), fsa.of_pack(pack, "suffix")

    def _strips(self, form: str):
        """(affix, remainder) for each affix that ends or begins ``form``."""
        for n in self.back.walk(form[::-1]):
            for a in self.by_text["suffix", form[len(form) - n :]]:
                yield a, form[: len(form) - n].rstrip(ZWNJ) + a.restore_to
        for n in self.front.walk(form):
            for a in self.by_text["prefix", form[:n]]:
                yield a, form[n:].lstrip(ZWNJ)

    def analyse(self, word: str, retry_half_space: bool = True) -> list[Analysis]:
        out = self._analyse(word)
        if not out and retry_half_space and " " in word:
            out = self._analyse(word.replace(" ", ZWNJ))
        return sorted(out, key=lambda a: (len(a.prefixes) + len(a.suffixes), -len(a.stem), a.stem, a.prefixes, a.suffixes, a.stem_tag))

    def _analyse(self, word: str) -> set[Analysis]:
        found: set[Analysis] = set()
        front: list[tuple[str, tuple[Affix, ...]]] = [(word, ())]
        for _ in range(self.depth + 1):
            nxt = []
            for form, stripped in front:
                for tag in self.pack.lexicon.get(form, ()):
                    if (got := self._tag(tag, stripped)) is not None:
                        pre = tuple(a.text for a in stripped if a.side == "prefix")
                        suf = tuple(a.text for a in reversed(stripped) if a.side == "suffix")
                        found.add(Analysis(form, tag, pre, suf, got))
                nxt += [(rest, (*stripped, a)) for a, rest in self._strips(form) if rest]
            front = nxt
        return found

    def _tag(self, tag: str, stripped: tuple[Affix, ...]) -> str | None:
        """Tag of the whole word if the stripped affixes (outermost first) allow the stem's tag."""
        if self.mode == "chain":
            for a in reversed(stripped):
                if tag not in a.accepts:
                    return None
                tag = a.yields
            return tag
        if self.mode == "union" and stripped and not any(tag in a.accepts for a in stripped):
            return None
        return stripped[0].yields if stripped else tag

    def bind(self, word: str) -> str:
        """The word with a half space at each border whose affix asks for one (best analysis)."""
        found = self.analyse(word, retry_half_space=False)
        if not found or ZWNJ in word:
            return word
        best, out = found[0], word
        half = {a.text for a in self.pack.affixes if a.bind == "half"}
        head, tail = "", ""
        for p in best.prefixes:
            if out.startswith(p):
                out = out[len(p) :]
                head += p + (ZWNJ if p in half else "")
        for s in reversed(best.suffixes):
            if out.endswith(s):
                out = out[: -len(s)]
                tail = (ZWNJ if s in half else "") + s + tail
        return head + out + tail


def match_rule(rule: Rule, items: list[tuple[str, str]]) -> bool:
    """Whether the (form, category) items fill the rule's slots in order, optional ones or not."""

    def go(i: int, j: int) -> bool:
        if i == len(rule.slots):
            return j == len(items)
        slot = rule.slots[i]
        fits = j < len(items) and (items[j][0] == slot.literal if slot.literal else items[j][1] == slot.cat)
        return (fits and go(i + 1, j + 1)) or (slot.optional and go(i + 1, j))

    return go(0, 0)


def features(rules: tuple[Rule, ...], items: list[tuple[str, str]]) -> list[Rule]:
    return [r for r in rules if match_rule(r, items)]


def pattern(rule: Rule, letters: dict[str, str]) -> str:
    """A rule of category slots as a pattern over a sentence's tag letters."""
    return "".join(letters[slot.cat] + ("?" if slot.optional else "") for slot in rule.slots)


# --- relational form -----------------------------------------------------------
AFFIXES = "lang string, side string, affix string, yields string, kind string, accepts array<string>, back string, light boolean"


def affix_rows(packs: dict[str, LanguagePack], kind: str | None = None) -> list[tuple]:
    return [(lang, a.side, a.text, a.yields, a.kind, list(a.accepts), a.restore_to, a.light) for lang, p in packs.items() for a in p.affixes if kind in (None, a.kind)]


def affix_table(spark, packs: dict[str, LanguagePack], kind: str | None = None) -> DataFrame:
    """The packs' affixes of both sides as a table; ``kind`` keeps inflection or derivation only."""
    return spark.createDataFrame(affix_rows(packs, kind), AFFIXES)


def longest(packs: dict[str, LanguagePack]) -> int:
    return max((len(a.text) for p in packs.values() for a in p.affixes), default=1)


def strip_once(frontier: DataFrame, affixes: DataFrame, most: int, mode: str = "chain") -> DataFrame:
    """One more affix off each form: beginnings and endings of up to ``most`` letters become keys of an equi join, no theta join.

    ``frontier``: (lang, word, form, prefixes, suffixes, need, tag): the affixes off so far in word order, the
    tags that may be left (null: any), the tag that the outermost affix gives the word.
    """
    sizes = F.explode(F.sequence(F.lit(1), F.least(F.lit(most), F.length("form") - 1))).alias("size")
    cut = frontier.filter(F.length("form") > 1).select("*", sizes)
    ends = F.array(F.struct(F.lit("suffix").alias("side"), F.expr("right(form, size)").alias("affix")), F.struct(F.lit("prefix").alias("side"), F.expr("left(form, size)").alias("affix")))
    keyed = cut.select("*", F.inline(ends))
    joined = keyed.join(F.broadcast(affixes), ["lang", "side", "affix"])
    if mode == "chain":
        joined = joined.filter(F.col("need").isNull() | F.array_contains("need", F.col("yields")) | (F.col("yields") == "X"))
    suffix = F.col("side") == "suffix"
    form = F.when(suffix, F.concat(F.expr("left(form, length(form) - size)"), "back")).otherwise(F.expr("substr(form, size + 1)"))
    need = F.col("accepts") if mode != "union" else F.array_distinct(F.concat("accepts", F.coalesce("need", F.array().cast("array<string>"))))
    return joined.select(
        "lang", "word", form.alias("form"), F.when(suffix, F.col("prefixes")).otherwise(F.concat("prefixes", F.array("affix"))).alias("prefixes"),
        F.when(suffix, F.concat(F.array("affix"), "suffixes")).otherwise(F.col("suffixes")).alias("suffixes"), need.alias("need"), F.coalesce("tag", "yields").alias("tag"),
    )


def analyse_table(words: DataFrame, lexicon: DataFrame, affixes: DataFrame, most: int, depth: int = 2, mode: str = "chain", least: int = 3) -> DataFrame:
    """(lang, word, stem, stem_tag, prefixes, suffixes, n_affixes, tag): analyses of distinct words, affixes of both sides.

    ``lexicon`` has (lang, word, cat). In mode ``chain`` the contract is checked at
    each step, in ``union`` the stem's tag may be any expected one, in ``unchecked``
    none is. ``tag`` is what the outermost affix yields.
    """
    none = F.array().cast("array<string>")
    front = words.select("lang", "word", F.col("word").alias("form"), none.alias("prefixes"), none.alias("suffixes"), F.lit(None).cast("array<string>").alias("need"), F.lit(None).cast("string").alias("tag"))
    stems = lexicon.select("lang", F.col("word").alias("form"), F.col("cat").alias("stem_tag"))
    levels = None
    for _ in range(depth):
        front = strip_once(front, affixes, most, mode).filter(F.length("form") >= least)
        levels = front if levels is None else levels.unionByName(front)
    joined = levels.join(stems, ["lang", "form"])
    if mode != "unchecked":
        joined = joined.filter(F.array_contains("need", F.col("stem_tag")))
    joined = joined.withColumn("n_affixes", F.size("prefixes") + F.size("suffixes"))
    return joined.select("lang", "word", F.col("form").alias("stem"), "stem_tag", F.array_join("prefixes", "+").alias("prefixes"), F.array_join("suffixes", "+").alias("suffixes"), "n_affixes", "tag").distinct()


def word_rules(words: DataFrame, lexicon: DataFrame, packs: dict[str, LanguagePack], depth: int = 2, least: int = 3) -> DataFrame:
    """(lang, word, rule): the ways to take words apart that ``analyse_table`` finds in mode ``chain``, as texts ``lang:prefixes<stem tag>suffixes``.

    All words of a record batch lose an affix at a time; only forms that have lost one meet the lexicon (lang, word, cat)."""
    affixes = {lang: pack.affixes for lang, pack in packs.items()}

    def stripped(forms: pa.Array, own: tuple[Affix, ...], need: tuple[str, ...] | None) -> Iterator[tuple[Affix, np.ndarray, pa.Array]]:
        sizes = pc.utf8_length(forms).to_numpy()
        for a in own:
            if need is not None and a.yields != "X" and a.yields not in need:
                continue
            n = len(a.text)
            here = np.flatnonzero((pc.ends_with if a.side == "suffix" else pc.starts_with)(forms, a.text).to_numpy(zero_copy_only=False) & (sizes > n))
            here = here[sizes[here] - n + (len(a.restore_to) if a.side == "suffix" else 0) >= least]
            if len(here):
                rest = forms.take(pa.array(here))
                yield a, here, pc.binary_join_element_wise(pc.utf8_slice_codeunits(rest, 0, -n), a.restore_to, "") if a.side == "suffix" else pc.utf8_slice_codeunits(rest, n)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lang in pc.unique(b.column(0)).to_pylist():
                if lang not in affixes:
                    continue
                words = b.column(1).filter(pc.fill_null(pc.equal(b.column(0), lang), False))
                front = [(np.arange(len(words)), words, "", "", None)]
                for _ in range(depth):
                    nxt = []
                    for at, forms, pre, suf, need in front:
                        for a, here, rest in stripped(forms, affixes[lang], need):
                            nxt.append((at[here], rest, *((pre, a.text + ("+" + suf if suf else "")) if a.side == "suffix" else ((pre + "+" if pre else "") + a.text, suf)), a.accepts))
                    front = nxt
                    for at, forms, pre, suf, need in front:
                        n = len(at)
                        yield pa.RecordBatch.from_arrays([pa.array([lang] * n), words.take(pa.array(at)), forms, pa.array([f"{lang}:{pre}<"] * n), pa.array([f">{suf}"] * n), pa.array(["," + ",".join(need) + ","] * n)], names=["lang", "word", "form", "pre", "suf", "need"])

    forms = words.select("lang", "word").mapInArrow(run, "lang string, word string, form string, pre string, suf string, need string")
    stems = lexicon.select("lang", F.col("word").alias("form"), "cat")
    found = matched(forms, stems, ["lang", "form"]).filter(F.instr("need", F.concat(F.lit(","), "cat", F.lit(","))) > 0)
    return found.select("lang", "word", F.concat("pre", "cat", "suf").alias("rule")).distinct()


def best_stem(analyses: DataFrame, lexicon: DataFrame) -> DataFrame:
    """One analysis a word: one whose affixes yield the word's own tag first, then fewest affixes, longest stem, most
    frequent stem, then in order. ``lexicon`` has (lang, word, n, cat)."""
    joined = analyses.join(lexicon.select("lang", F.col("word").alias("stem"), "n"), ["lang", "stem"])
    joined = joined.join(lexicon.select("lang", "word", F.col("cat").alias("own")), ["lang", "word"], "left")
    agrees = F.coalesce((F.col("tag") == F.col("own")) | ((F.col("tag") == "X") & F.col("own").isin("N", "V")), F.lit(False))
    order = W.partitionBy("lang", "word").orderBy(F.desc(agrees), "n_affixes", F.desc(F.length("stem")), F.desc("n"), "stem", "prefixes", "suffixes", "tag")
    return joined.withColumn("rank", F.row_number().over(order)).filter("rank = 1").select("lang", "word", "stem", "stem_tag", "prefixes", "suffixes", "tag")
