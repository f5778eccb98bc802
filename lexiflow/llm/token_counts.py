"""Token counts by a compiled finite-state transducer.

The byte-pair rules of a vocabulary become a deterministic transducer over
bytes. Its state keeps what any later byte can still depend on: the longest
suffix that begins some token and, for each position inside that suffix, the
last token there and the number of tokens up to it. Each transition carries the
change of the token count. States and transitions are determinised when they
are first met and kept in a table that a worker process shares among its tasks.

The vocabulary's splitter is an automaton over characters (kinds of runs, a white-space
run whose last character is held back, an apostrophe that may open a contraction). Its
state and that of the byte transducer, as values that mean the same in any process, are
the state of a text. A chunk's map takes the state before it to the state after it and the
tokens made on the way. Between a character that is no white space and one that is,
every state leads to the same one: beyond the first such place a chunk's map is the same for
all states, and only what lies before it is run for each. Where a chunk has none, the
state that the text before it leads to is run ahead. Maps compose associatively; a tree
scan joins a text's, and texts of more than ``LONG`` characters are chunks in rows of their
own, so several tasks share one text.

Null or empty texts count 0 bytes and 0 tokens. Texts are counted whole, however long.
Rows come out one for one, repeated rows too; an empty table gives no rows. Columns other
than the two named are not read, so they may have any name.
"""

from __future__ import annotations

import json
import pickle
from dataclasses import dataclass

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexiflow.llm.common import pump, slabs
from lexiflow.llm.pieces import BYTE_SPLIT, UNSAFE, byte_alphabet, vocabulary
from lexiflow.plans import spread

#: Fixed value: the vocabulary's split for any Unicode text.
ANY_SPLIT = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
SYNC = regex.compile(r"(?<=\S)(?=\s)")
CHUNK, LONG, BACK = 1 << 16, 1 << 20, 256
START = -1


class CountTransducer:
    """Deterministic byte transducer of one byte-level vocabulary."""

    def __init__(self, path: str, cap: int = 400_000):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        back = byte_alphabet()
        raw = lambda s: bytes(back[c] for c in s)
        self.specials = [t["content"] for t in spec["added_tokens"]]
        special = set(self.specials)
        self.token = {raw(s): i for s, i in spec["model"]["vocab"].items() if s not in special}
        self.bytes_of = {i: b for b, i in self.token.items()}
        merges = (m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"])
        self.rank = {(raw(a), raw(b)): r for r, (a, b) in enumerate(merges)}
        self.parts = {self.token[a + b]: (self.token[a], self.token[b]) for a, b in self.rank}
        self.joins = {pair: made for made, pair in self.parts.items()}
        self.prefixes = {b[:k] for b in self.token for k in range(len(b))}
        self.pairs: dict[tuple[int, int], bool] = {}
        self.cap = cap
        self.memo: dict[str, int] = {}
        self._reset()

    def _reset(self) -> None:
        self.state_ids = {(b"", (START,), (0,)): 0}
        self.states = [(b"", (START,), (0,))]
        self.moves: list[dict[int, tuple[int, int]]] = [{}]

    def merged(self, word: bytes) -> list[bytes]:
        """Plain merging by rank; the definition that ``stands`` is tested against."""
        parts = [word[i : i + 1] for i in range(len(word))]
        while len(parts) > 1:
            best = min(range(len(parts) - 1), key=lambda i: self.rank.get((parts[i], parts[i + 1]), 1 << 30))
            if (parts[best], parts[best + 1]) not in self.rank:
                break
            a, b, out, i = parts[best], parts[best + 1], [], 0
            while i < len(parts):
                if i + 1 < len(parts) and parts[i] == a and parts[i + 1] == b:
                    out.append(a + b)
                    i += 2
                else:
                    out.append(parts[i])
                    i += 1
            parts = out
        return parts

    def stands(self, left: int, right: int) -> bool:
        """Whether two tokens can be neighbours in a merged word.

        The two are unmerged step by step, the later merge first; if a merge over
        the border was possible earlier than what is still unmerged, they can't.
        """
        if left == START:
            return True
        if (known := self.pairs.get((left, right))) is None:
            known = self.pairs[left, right] = self._unmerge(left, right)
        return known

    def _unmerge(self, left: int, right: int) -> bool:
        joins, parts = self.joins, self.parts
        before = 1 << 30
        while True:
            if joins.get((left, right), 1 << 30) < before:
                return False
            a, b = parts.get(left), parts.get(right)
            if a is None and b is None:
                return True
            if b is None or (a is not None and left > right):
                before, left = left, a[1]
            else:
                before, right = right + 1, b[0]

    def _compile(self, state: int, byte: int) -> tuple[int, int]:
        suffix, lasts, counts = self.states[state]
        grown = suffix + bytes((byte,))
        for k in range(len(suffix), -1, -1):
            token = self.token.get(grown[len(suffix) - k :])
            if token is not None and self.stands(lasts[k], token):
                break
        else:
            raise ValueError("the vocabulary lacks a byte")
        count = counts[k] + 1
        keep = len(grown)
        while grown[len(grown) - keep :] not in self.prefixes:
            keep -= 1
        suffix2 = grown[len(grown) - keep :]
        open_at = [suffix2[keep - j :] in self.prefixes for j in range(keep + 1)]
        lasts2 = tuple(x if ok else None for x, ok in zip((token, *lasts), open_at))
        counts2 = tuple(x - count if ok else None for x, ok in zip((count, *counts), open_at))
        key = (suffix2, lasts2, counts2)
        if (to := self.state_ids.get(key)) is None:
            to = self.state_ids[key] = len(self.states)
            self.states.append(key)
            self.moves.append({})
        self.moves[state][byte] = (to, count)
        return to, count

    def _run(self, word: bytes) -> int:
        state = total = 0
        moves = self.moves
        for byte in word:
            step = moves[state].get(byte)
            if step is None:
                step = self._compile(state, byte)
            state = step[0]
            total += step[1]
        return total

    def pieces(self, pieces: list[str]) -> int:
        memo = self.memo
        try:
            return sum(map(memo.__getitem__, pieces))
        except KeyError:
            for p in set(pieces).difference(memo):
                memo[p] = self._run(p.encode("utf-8", "surrogatepass"))
            total = sum(map(memo.__getitem__, pieces))
            if len(memo) > self.cap:
                memo.clear()
            if len(self.states) > self.cap:
                self._reset()
            return total

    def between(self, text: str) -> int:
        """Tokens of a stretch that nothing outside it touches."""
        for s in self.specials:
            if s in text:
                parts = text.split(s)
                return len(parts) - 1 + sum(map(self.between, parts))
        if not text:
            return 0
        return self.pieces((ANY_SPLIT if UNSAFE.search(text) else BYTE_SPLIT).findall(text))

    # --- the state of a text ---------------------------------------------------
    def _number(self, key: tuple) -> int:
        if (found := self.state_ids.get(key)) is None:
            found = self.state_ids[key] = len(self.states)
            self.states.append(key)
            self.moves.append({})
        return found

    def _feed(self, at: int, text: str) -> tuple[int, int]:
        total, moves = 0, self.moves
        for byte in text.encode("utf-8", "surrogatepass"):
            step = moves[at].get(byte)
            if step is None:
                step = self._compile(at, byte)
            at = step[0]
            total += step[1]
        return at, total

    def run(self, state: State, text: str) -> tuple[State, int]:
        """State after ``text`` and the change of the token count on the way."""
        if len(self.states) > self.cap:
            self._reset()
        kind, held, key = state
        at, total, feed = self._number(key), 0, self._feed
        for m in RUN.finditer(text):
            now, part = KIND[m.lastgroup], m.group()
            if kind == "A":  # an apostrophe at the start of a piece, perhaps with a letter of a contraction
                while part and kind == "A":
                    ch, part = part[0], part[1:]
                    if held + ch in CONTRACTIONS:
                        total += feed(0, held + ch)[1]
                        kind, held, at = "0", "", 0
                    elif held == "'" and ch in "rvl":
                        held += ch
                    else:
                        part = ch + part
                        at, n = feed(0, "'")
                        total += n
                        kind = "O"
                        if len(held) > 1:
                            at, n = feed(0, held[1:])
                            total += n
                            kind = "L"
                        held = ""
                if not part:
                    continue
            if kind == "S":
                if now == "S":
                    at, n = feed(at, held + part[:-1])
                    total, held = total + n, part[-1]
                    continue
                # the run ends: its last character opens the next piece if it is a space, else it is one
                at, n = feed(0, held)
                total += n
                if held == " ":
                    at, n = feed(at, part)
                    total, kind, held = total + n, now, ""
                    continue
                kind, held, at = "0", "", 0
            if now == "S":
                at, n = feed(0, part[:-1])
                total, kind, held = total + n, "S", part[-1]
            elif kind == now:
                at, n = feed(at, part)
                total += n
            elif now == "O" and part[0] == "'":
                kind, held, at = "A", "'", 0
                if len(part) > 1:
                    at, n = feed(0, part)
                    total, kind, held = total + n, "O", ""
            else:
                at, n = feed(0, part)
                total, kind = total + n, now
        return (kind, held, self.states[at] if kind in "LNOS" else EMPTY), total

    def closing(self, state: State) -> int:
        """Tokens that the held back characters of a state make where the text ends or a border follows."""
        kind, held, key = state
        if kind == "S":
            return self._feed(self._number(key), held)[1]
        return self._feed(0, "'")[1] + self._feed(0, held[1:])[1] if kind == "A" else 0

    def chunk_map(self, chunk: str, before: str = "") -> ChunkMap:
        """Map of a chunk; ``before`` is text right before it, from which the state at its start is foreseen."""
        first = SYNC.search(chunk)
        if first is None:
            out = ChunkMap(chunk, None, {})
        else:
            at = last = first.start()
            for m in SYNC.finditer(chunk, max(at, len(chunk) - 4096)):
                last = m.start()
            tail, n = self.run(FIRST, chunk[last:])
            out = ChunkMap(chunk[:at], (tail, self.between(chunk[at:last]) + n), {})
        sure = None
        for sure in SYNC.finditer(before):
            pass
        self.apply(out, self.run(FIRST, before[sure.start() :] if sure else before)[0])
        return out

    def apply(self, f: ChunkMap, state: State) -> tuple[State, int]:
        """What a map makes of a state; a state that is new to it is run through its head."""
        if (known := f.table.get(state)) is None:
            end, n = self.run(state, f.head)
            known = (end, n) if f.rest is None else (f.rest[0], n + self.closing(end) + f.rest[1])
            f.table[state] = known
        return known

    def compose(self, f: ChunkMap, g: ChunkMap) -> ChunkMap:
        """First ``f``, then ``g``."""
        table = {}
        for state, (end, n) in f.table.items():
            last, m = self.apply(g, end)
            table[state] = (last, n + m)
        if f.rest is not None:
            last, m = self.apply(g, f.rest[0])
            return ChunkMap(f.head, (last, f.rest[1] + m), table)
        return ChunkMap(f.head + g.head, g.rest, table)

    def scan(self, maps: list[ChunkMap]) -> int:
        """Tokens of a text from its chunks' maps, joined two by two."""
        while len(maps) > 1:
            maps = [self.compose(*maps[i : i + 2]) if i + 1 < len(maps) else maps[i] for i in range(0, len(maps), 2)]
        state, n = self.apply(maps[0], FIRST)
        return n + self.closing(state)

    def count(self, text: str | None, chunk: int = CHUNK) -> int:
        if not text:
            return 0
        if len(text) <= chunk:
            return self.between(text)
        for s in self.specials:
            if s in text:
                parts = text.split(s)
                return len(parts) - 1 + sum(self.count(p, chunk) for p in parts)
        return self.scan([self.chunk_map(text[i : i + chunk], text[max(0, i - BACK) : i]) for i in range(0, len(text), chunk)])


#: Kind of the open run, characters held back, state of the byte transducer.
State = tuple[str, str, tuple]
EMPTY = (b"", (START,), (0,))
FIRST: State = ("0", "", EMPTY)
RUN = regex.compile(r"(?P<letters>\p{L}+)|(?P<numbers>\p{N}+)|(?P<space>\s+)|(?P<others>[^\s\p{L}\p{N}]+)")
KIND = {"letters": "L", "numbers": "N", "space": "S", "others": "O"}
#: The contractions of the vocabulary's split.
CONTRACTIONS = frozenset(("'s", "'t", "'re", "'ve", "'m", "'ll", "'d"))


@dataclass
class ChunkMap:
    """Map of a chunk: its head, run for each state; state and tokens after the rest, the same for all (None: all is head); results known so far."""

    head: str
    rest: tuple[State, int] | None
    table: dict[State, tuple[State, int]]


_machines: dict[str, CountTransducer] = {}


def machine(path: str) -> CountTransducer:
    if path not in _machines:
        _machines[path] = CountTransducer(path)
    return _machines[path]


def count_tokens(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 1024, long: int = LONG, chunk: int = CHUNK) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) for each row of ``docs``."""
    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    # texts that hold a special string are cut there, in one task
    special = F.lit(False)
    for s in special_strings(path):
        special = special | F.contains("text", F.lit(s))
    shared = (F.length("text") > long) & ~special

    def work():
        count = machine(path).count

        def step(batch: pa.RecordBatch):
            texts = batch.column(1).to_pylist()
            sizes, totals = [], []
            for a, b in slabs(texts):
                sizes += [len(t.encode("utf-8", "surrogatepass")) if t else 0 for t in texts[a:b]]
                totals += [count(t) for t in texts[a:b]]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(totals, pa.int64())], names=["id", "n_bytes", "n_tokens"])

        return step

    whole = pump(rows.filter(~F.coalesce(shared, F.lit(False))), f"id {kind}, n_bytes bigint, n_tokens bigint", work)
    out = whole.unionByName(_count_shared(rows.filter(shared), path, kind, chunk))
    return out.select(F.col("id").alias(id_col), "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def _count_shared(rows: DataFrame, path: str, kind: str, chunk: int) -> DataFrame:
    """(id, n_bytes, n_tokens) of long texts: a row a chunk with the end of the text before it, maps in parallel, one scan a text."""
    marked = rows.withColumn("row", F.monotonically_increasing_id()).withColumn("n_bytes", F.octet_length("text").cast("long"))
    starts = F.sequence(F.lit(0), F.length("text") - 1, F.lit(chunk))
    cut = marked.select("row", "id", "n_bytes", "text", F.posexplode(starts).alias("seq", "at"))
    back = F.least(F.col("at"), F.lit(BACK))
    parts = cut.select("row", "id", "n_bytes", "seq", F.substring("text", F.col("at") + 1, F.lit(chunk)).alias("part"), F.substring("text", F.col("at") + 1 - back, back).alias("back"))
    # the chunks of one text go to many tasks
    parts = parts.repartition(F.col("row"), F.col("seq"))

    def maps():
        made = machine(path).chunk_map

        def step(batch: pa.RecordBatch):
            for k in range(batch.num_rows):
                one = batch.slice(k, 1)
                found = pickle.dumps(made(one.column(4)[0].as_py(), one.column(5)[0].as_py()))
                yield pa.RecordBatch.from_arrays([*one.columns[:4], pa.array([found], pa.binary())], names=["row", "id", "n_bytes", "seq", "map"])

        return step

    mapped = pump(parts, f"row bigint, id {kind}, n_bytes bigint, seq int, map binary", maps)
    gathered = mapped.groupBy("row", "id", "n_bytes").agg(F.array_sort(F.collect_list(F.struct("seq", "map"))).alias("maps")).select("id", "n_bytes", F.col("maps.map").alias("maps"))

    def scan():
        joined = machine(path).scan

        def step(batch: pa.RecordBatch):
            totals = [joined([pickle.loads(m) for m in held]) for held in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:2], pa.array(totals, pa.int64())], names=["id", "n_bytes", "n_tokens"])

        return step

    return pump(gathered, f"id {kind}, n_bytes bigint, n_tokens bigint", scan)


def special_strings(path: str) -> list[str]:
    with open(path, encoding="utf-8") as f:
        return [t["content"] for t in json.load(f)["added_tokens"]]


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(spread(spark.read.parquet(f"{sf_dir}/documents.parquet")), vocabulary("byte_bpe_50k.json"))
