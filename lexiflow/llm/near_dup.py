"""Near-duplicate classes by one-permutation hashing.

One pass over the texts hashes each document's distinct word shingles with one
function; the hash range is cut into bins and each bin keeps its least value.
An empty bin borrows from the first full one in an order of all bins that is fixed
for it (optimal densification), so it finds a donor however small the set is. Groups of bins are bucket keys. Documents with the same
words are one node. In a bucket, edges form a star around its least node instead
of all pairs; each edge is confirmed on full shingle sets.

A star can miss a link between two outer nodes. So the buckets whose nodes are
still in several classes are looked at again, first by stars around other centres;
then the nodes outside a bucket's largest class meet all its nodes, block by block
on full sets, so that no link between classes is lost.

Null texts and texts without words have an empty set and no link. Rows with a
null id get no class and are kept. Rows that share an id share its class. Texts are
read whole however long; an empty table gives no rows. Only the two named columns
are read, so other columns may have any name.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lexiflow.llm.common import Scratch, only, pump, slabs, worker_memo
from lexiflow.plans import spread

LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
BINS, ROWS = 256, 6
M1, M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
#: Rows of a broadcast side at most: of any kind, and of a few numbers keyed by one.
BROADCAST_ROWS, BROADCAST_IDS = 100_000, 500_000
TURNS = 2
WORDS_KEPT = 200_000
_known: dict[bytes, int] = worker_memo()


def words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(LOWER).split() if text else []


def _hash_word(word: bytes) -> int:
    return int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")


def word_hashes(ws: list[bytes]) -> np.ndarray:
    """64-bit hashes, by a bounded memo that the tasks of a worker share."""
    try:
        return np.fromiter(map(_known.__getitem__, ws), np.uint64, len(ws))
    except KeyError:
        if not _known:
            only(_known)
        if len(_known) > WORDS_KEPT:
            _known.clear()
        for w in set(ws).difference(_known):
            _known[w] = _hash_word(w)
        return np.fromiter(map(_known.__getitem__, ws), np.uint64, len(ws))


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(ws: list[bytes], size: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; fewer words make one shingle."""
    if not ws:
        return np.zeros(0, np.uint64)
    h = word_hashes(ws)
    n = min(size, len(h))
    acc = np.zeros(len(h) - n + 1, np.uint64)
    with np.errstate(over="ignore"):
        for k in range(n):
            acc = acc * M1 + (h[k : len(h) - n + 1 + k] ^ M2)
        acc = mix(acc + np.uint64(n))
    return np.unique(acc)


def places(bins: int) -> np.ndarray:
    """[i, j]: the place of bin j in the order in which bin i asks all bins when it is empty."""
    i = np.arange(bins, dtype=np.uint64)[:, None]
    j = np.arange(bins, dtype=np.uint64)[None, :]
    with np.errstate(over="ignore"):
        order = mix(mix(i * M1 + np.uint64(1)) + j * M2).argsort(axis=1)
    return order.argsort(axis=1).astype(np.uint16)


PLACES = places(BINS)


def signature(shingles: np.ndarray) -> np.ndarray:
    """One value a bin: least hash in it, or that of the first non-empty bin it asks."""
    where = (shingles >> np.uint64(56)).astype(np.int64)
    out = np.zeros(BINS, np.uint64)
    first = np.concatenate([[True], where[1:] != where[:-1]])
    full = where[first]
    out[full] = shingles[first]
    if len(full) < BINS:
        empty = np.ones(BINS, bool)
        empty[full] = False
        empty = np.flatnonzero(empty)
        out[empty] = out[full[PLACES[empty[:, None], full].argmin(axis=1)]]
    return out


def bands(sig: np.ndarray) -> np.ndarray:
    """Bucket keys: a hash of each group of ``ROWS`` bins and the group's number."""
    n = BINS // ROWS
    part = sig[: n * ROWS].reshape(n, ROWS)
    acc = np.arange(1, n + 1, dtype=np.uint64) * M2
    with np.errstate(over="ignore"):
        for k in range(ROWS):
            acc = mix(acc * M1 + part[:, k])
    return acc.view(np.int64)


def digest(ws: list[bytes]) -> bytes | None:
    return hashlib.blake2b(b" ".join(ws), digest_size=16).digest() if ws else None


def sketch(texts: DataFrame, size: int) -> DataFrame:
    """(id, n_shingles, same, keys) of (id, text): set size, digest of the word sequence, bucket keys."""

    def work():
        def step(batch: pa.RecordBatch):
            texts = batch.column(1).to_pylist()
            for a, b in slabs(texts):
                counts, same, keys = [], [], []
                for text in texts[a:b]:
                    ws = words(text)
                    found = shingle_set(ws, size)
                    counts.append(len(found))
                    same.append(digest(ws))
                    keys.append(bands(signature(found)) if len(found) else None)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array(counts, pa.int64()), pa.array(same, pa.binary()), pa.array(keys, pa.list_(pa.int64()))], names=["id", "n_shingles", "same", "keys"]
                )

        return step

    return pump(texts, "id bigint, n_shingles bigint, same binary, keys array<bigint>", work)


def confirm(edges: DataFrame, texts: DataFrame, size: int) -> DataFrame:
    """(a, b, shared, total) of each edge, counted on full shingle sets.

    ``edges`` are (a, b); the texts of both ends are joined on, so one centre's
    edges spread over tasks as the shuffle's skew handling likes.
    """
    left = texts.select(F.col("node").alias("a"), F.col("text").alias("ta"))
    right = texts.select(F.col("node").alias("b"), F.col("text").alias("tb"))
    paired = edges.select("a", "b").join(right, "b").join(left, "a").select("a", "b", "ta", "tb")

    def work():
        held: list = [None, None]

        def step(batch: pa.RecordBatch):
            ta, tb = batch.column(2), batch.column(3)
            shared, total = [], []
            for i, a in enumerate(batch.column(0).to_pylist()):
                if held[0] != a:
                    held[:] = [a, shingle_set(words(ta[i].as_py()), size)]
                x, y = held[1], shingle_set(words(tb[i].as_py()), size)
                n = len(np.intersect1d(x, y, assume_unique=True))
                shared.append(n)
                total.append(len(x) + len(y) - n)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(shared, pa.int64()), pa.array(total, pa.int64())], names=["a", "b", "shared", "total"])

        return step

    return pump(paired, "a bigint, b bigint, shared bigint, total bigint", work)


def components(scratch: Scratch, edges: DataFrame, tag: str, rounds: int = 40) -> DataFrame:
    """(node, root): least node reachable over ``edges`` (a, b), for nodes that have an edge.

    Large-star and small-star steps in turn; each step's table is written, so the
    lineage stays short. A hub's neighbours are never gathered: only their least is, and
    it goes to them by broadcast unless the edges have more than ``BROADCAST_IDS`` ends.
    """
    both = lambda e: e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
    now = scratch.keep(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a != b").distinct(), f"{tag}-0")
    n = now.count()
    for step in range(rounds):
        sent = F.broadcast if 2 * n <= BROADCAST_IDS else (lambda df: df)
        # large star: every neighbour above the node goes to the least of the neighbourhood
        near = both(now)
        least = near.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = near.join(sent(least), "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a != b").distinct()
        # small star: a node and its lower neighbours go to the least of them
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        lowest = large.join(sent(low), "a")
        nxt = lowest.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b"))).filter("a != b").distinct()
        nxt = scratch.keep(nxt, f"{tag}-{step + 1}")
        # all edges point at a root iff no target is a source and each source has one target
        facts = nxt.agg(F.count("*").alias("n"), F.count_distinct("a").alias("sources")).first()
        deep = nxt.join(nxt.select(F.col("a").alias("b")), "b", "left_semi").limit(1).count() if facts["n"] == facts["sources"] else 1
        scratch.drop(f"{tag}-{step}")
        now, n = nxt, facts["n"]
        if not deep:
            break
    else:
        raise RuntimeError("classes did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def small(df: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` as the broadcast side of a join if it has at most ``most`` rows; beyond that the join shuffles."""
    return F.broadcast(df) if df.count() <= most else df


class Classes:
    """One run: sketches, nodes, links and classes of the rows of ``docs``.

    A node is a word sequence. Its number means nothing but itself, so ids that stand
    in several rows do not mix up their texts. With ``tie`` the nodes of one id are one class.
    """

    def __init__(self, docs: DataFrame, size: int, percent: int, id_col: str, text_col: str, tie: bool):
        self.scratch, self.size, self.percent = Scratch(docs.sparkSession, "near-dup"), size, percent
        keep = self.scratch.keep
        self.texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
        self.rows = keep(sketch(self.texts, size), "sketch")
        self.repeated = keep(self.rows.filter("id IS NOT NULL").groupBy("id").count().filter("count > 1").select("id"), "repeated")
        named = self.rows.filter("same IS NOT NULL AND id IS NOT NULL")
        # numbers are unique as they are written, whichever attempt of a task wrote them
        self.heads = keep(named.groupBy("same").agg(F.min("id").alias("id")).withColumn("node", F.monotonically_increasing_id()), "heads")
        nodes = named.join(self.heads, ["same", "id"]).select("node", "n_shingles", F.explode("keys").alias("key"))
        # buckets with one node lead nowhere
        keys = nodes.groupBy("key").agg(F.count("*").alias("n"), F.min("node").alias("centre"), F.min_by("n_shingles", "node").alias("centre_size")).filter("n > 1")
        keys = keep(keys, "keys")
        self.buckets = keep(nodes.join(small(keys, BROADCAST_IDS), "key"), "buckets")
        links = self._tied(named) if tie else None
        stars = self.buckets.filter("node != centre").filter(self._fits("n_shingles", "centre_size")).select(F.col("centre").alias("a"), F.col("node").alias("b")).distinct()
        self.held = self._held_texts()
        found = self._settled(stars, 0)
        classes = components(self.scratch, found if links is None else found.unionByName(links), "classes-0")
        self.classes = self._more(classes)

    def _fits(self, x: str, y: str):
        return F.least(x, y) * 100 >= F.greatest(x, y) * self.percent

    def _tied(self, named: DataFrame) -> DataFrame:
        """Links between the nodes of an id that owns several."""
        owner = named.select("id", "same").join(self.repeated, "id", "left_semi").join(self.heads.select("same", "node"), "same").select("id", "node").distinct()
        return owner.join(owner.groupBy("id").agg(F.min("node").alias("m")), "id").filter("node != m").select(F.col("node").alias("a"), F.col("m").alias("b"))

    def _held_texts(self) -> DataFrame:
        """(node, text) of each node that shares a bucket.

        A row whose id stands in several rows counts only if its words are the node's.
        """
        wanted = self.heads.join(self.buckets.select("node").distinct(), "node", "left_semi").join(self.repeated.withColumn("again", F.lit(True)), "id", "left")
        wanted = self.scratch.keep(wanted.select("id", "node", "same", F.coalesce("again", F.lit(False)).alias("again")), "wanted")
        held = self.scratch.keep(self.texts.join(small(wanted.select("id", "node", "again"), BROADCAST_IDS), "id").select("node", "text", "again"), "texts")
        unsure = held.filter("again").select("node", "text").join(wanted.filter("again").select("node", "same"), "node")
        sure = self.scratch.keep(_same_words(unsure).groupBy("node").agg(F.min("text").alias("text")), "texts-again")
        return held.filter("NOT again").select("node", "text").unionByName(sure)

    def _settled(self, edges: DataFrame, turn: int) -> DataFrame:
        """Links among ``edges``, confirmed on full sets."""
        edges = self.scratch.keep(edges, f"stars-{turn}")
        found = self.scratch.keep(confirm(edges, self.held, self.size), f"tried-{turn}")
        return found.filter(F.col("shared") * 100 >= F.col("total") * self.percent).select("a", "b")

    def _more(self, classes: DataFrame) -> DataFrame:
        """Classes after stars around other centres and, for what is then still apart in a bucket, block by block."""
        edges = lambda c: c.select(F.col("node").alias("a"), F.col("root").alias("b"))
        for turn in range(1, TURNS + 1):
            left = self._open(classes, f"{turn}")
            if not left.limit(1).count():
                return classes
            order = F.xxhash64("node", F.lit(turn))
            centres = left.groupBy("key").agg(*[F.min_by(c, order).alias(f"c_{c}") for c in ("node", "root", "n_shingles")])
            spread = left.join(small(self.scratch.keep(centres, f"centres-{turn}"), BROADCAST_IDS), "key").filter("root != c_root").filter(self._fits("n_shingles", "c_n_shingles"))
            more = self._settled(spread.select(F.col("c_node").alias("a"), F.col("node").alias("b")).distinct(), turn)
            if not more.limit(1).count():
                break
            classes = components(self.scratch, edges(classes).unionByName(more), f"classes-{turn}")
        left = self._open(classes, "last")
        if left.limit(1).count():
            more = self.scratch.keep(_rest_links(self.scratch, self.held, left, self.size, self.percent), "links-rest")
            classes = components(self.scratch, edges(classes).unionByName(more), "classes-last")
        return classes

    def _open(self, classes: DataFrame, name: str) -> DataFrame:
        """(key, node, n_shingles, root) of the buckets of three nodes or more that still span several classes."""
        held = self.buckets.filter("n > 2").select("key", "node", "n_shingles").join(classes, "node", "left").withColumn("root", F.coalesce("root", "node"))
        held = self.scratch.keep(held, f"held-{name}")
        spans = held.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).filter("lo != hi").select("key")
        return self.scratch.keep(held.join(small(self.scratch.keep(spans, f"spans-{name}"), BROADCAST_IDS), "key"), f"open-{name}")

    def named_classes(self) -> DataFrame:
        """(same, class_id, first_same): least id of each node's class, and of that id's nodes in the class the first by digest."""
        nodes = self.classes.unionByName(self.classes.select(F.col("root").alias("node"), "root").distinct())
        member = self.scratch.keep(self.heads.join(nodes, "node").select("same", "id", "root"), "member")
        lead = self.scratch.keep(member.groupBy("root").agg(F.min(F.struct("id", "same")).alias("lead")), "lead")
        several = member.join(small(lead), "root").select("same", F.col("lead.id").alias("class_id"), F.col("lead.same").alias("first_same"))
        alone = self.heads.join(nodes, "node", "left_anti").select("same", F.col("id").alias("class_id"), F.col("same").alias("first_same"))
        return self.scratch.keep(several.unionByName(alone), "named")


def _same_words(held: DataFrame) -> DataFrame:
    """(node, text) of the rows of (node, text, same) whose text has the words of ``same``."""

    def work():
        def step(batch: pa.RecordBatch):
            ok = [digest(words(t)) == s for t, s in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist())]
            yield batch.filter(pa.array(ok, pa.bool_())).select(["node", "text"])

        return step

    return pump(held, "node bigint, text string", work)


def duplicate_classes(docs: DataFrame, size: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, component_id, kept) for each row of ``docs``."""
    run = Classes(docs, size, percent, id_col, text_col, tie=True)
    out = run.rows.select("id", "n_shingles", "same").join(small(run.named_classes()), "same", "left")
    least = F.when(F.col("id").isNotNull(), F.coalesce("class_id", "id"))
    return out.select(F.col("id").alias(id_col), "n_shingles", least.alias("component_id"), F.coalesce(F.col("id") == least, F.lit(True)).alias("kept"))


def _rest_links(scratch: Scratch, texts: DataFrame, rest: DataFrame, size: int, percent: int, few: int = 64, many: int = 256, hashes: int = 1 << 20) -> DataFrame:
    """Links (a, b) between nodes of different classes in the open buckets, from full sets.

    Buckets with the same largest class are taken together. Nodes outside that
    class stand in blocks of about ``few``, all nodes in groups of about ``many``,
    and of about ``hashes`` shingles at most; each block meets each group once and a matrix of the block's sets counts all
    overlaps with a node at a time. Of a node's links with one class one is given.
    """
    main = rest.groupBy("key", "root").count().groupBy("key").agg(F.max(F.struct("count", "root")).alias("m")).select("key", F.col("m.root").alias("main"))
    main = scratch.keep(main, "mains")
    member = scratch.keep(rest.join(small(main), "key").select("main", "node", "root", "n_shingles").distinct(), "members")
    apart, held = F.col("root") != F.col("main"), F.col("n_shingles")
    parts = lambda count, most, total: F.greatest(F.ceil(count / most), F.ceil(total / hashes), F.lit(1)).alias
    sizes = member.groupBy("main").agg(parts(F.count("*"), many, F.sum(held))("groups"), parts(F.count_if(apart), few, F.sum(F.when(apart, held).otherwise(0)))("blocks"))
    sizes = scratch.keep(sizes, "sizes")

    def sets():
        def step(batch: pa.RecordBatch):
            held = batch.column(1).to_pylist()
            for a, b in slabs(held):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array([shingle_set(words(t), size).tobytes() for t in held[a:b]], pa.binary())], names=["node", "held"])

        return step

    kept = pump(texts.join(member.select("node").distinct(), "node", "left_semi"), "node bigint, held binary", sets)
    full = scratch.keep(member.join(small(sizes), "main").join(kept, "node"), "member-sets")
    packed = F.collect_list(F.struct("node", "root", "held"))
    groups = full.withColumn("j", F.pmod(F.xxhash64("node"), "groups")).groupBy("main", "j").agg(packed.alias("nodes"))
    blocks = full.filter("root != main").withColumn("b", F.pmod(F.xxhash64("node", F.lit(1)), "blocks")).groupBy("main", "b", "groups").agg(packed.alias("block"))
    met = groups.join(blocks.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("groups") - 1))), ["main", "j"]).select("nodes", "block")

    def work():
        def step(batch: pa.RecordBatch):
            for nodes, block in zip(batch.column(0), batch.column(1)):
                nodes, block = nodes.as_py(), block.as_py()
                held = [np.frombuffer(x["held"], np.uint64) for x in block]
                ids, roots = np.asarray([x["node"] for x in block]), np.asarray([x["root"] for x in block])
                lens = np.asarray([len(h) for h in held])
                all_of, at = np.unique(np.concatenate(held), return_inverse=True)
                table = np.zeros((len(all_of) + 1, len(held)), np.uint8)
                table[at, np.repeat(np.arange(len(held)), lens)] = 1
                out = {}
                for x in nodes:
                    mine = np.frombuffer(x["held"], np.uint64)
                    place = np.searchsorted(all_of, mine)
                    place = place[all_of[np.minimum(place, len(all_of) - 1)] == mine]
                    shared = table[place].sum(axis=0, dtype=np.int64)
                    for k in np.flatnonzero((shared * 100 >= (len(mine) + lens - shared) * percent) & (roots != x["root"])):
                        out[int(ids[k]), x["root"]] = x["node"]
                yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in out], pa.int64()), pa.array(list(out.values()), pa.int64())], names=["a", "b"])

        return step

    return pump(met, "a bigint, b bigint", work)


def keep_one(docs: DataFrame, size: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each class, one with the least id.

    Texts that share an id and are no near-duplicates all stay; rows that repeat id and
    words stay once. Rows without an id or without words stay as they are.
    """
    run = Classes(docs, size, percent, id_col, text_col, tie=False)
    judged = run.rows.filter("id IS NOT NULL AND same IS NOT NULL").select("id", "same").join(small(run.named_classes()), "same")
    judged = judged.join(run.repeated.withColumn("again", F.lit(True)), "id", "left")
    judged = run.scratch.keep(judged.select("id", "same", ((F.col("id") == F.col("class_id")) & (F.col("same") == F.col("first_same"))).alias("stays"), F.coalesce("again", F.lit(False)).alias("again")), "judged")
    name = "__row" + "_" * max(map(len, docs.columns))
    long_id, ids = F.col(id_col).cast("long"), F.col("id").alias(name)
    out = run.scratch.keep(judged.filter("NOT again AND NOT stays").select(ids).unionByName(run.repeated.select(ids)), "out")
    single = docs.join(small(out, BROADCAST_IDS), long_id == F.col(name), "left_anti")
    several = docs.join(small(run.repeated.select(ids)), long_id == F.col(name), "left_semi")
    return single.unionByName(_kept_repeats(several, judged.filter("again AND stays"), id_col, text_col, name))


def _kept_repeats(docs: DataFrame, stay: DataFrame, id_col: str, text_col: str, name: str) -> DataFrame:
    """Of the rows of ``docs``, whose ids stand in several rows, one for each (id, same) of ``stay`` and those without words."""
    at = docs.columns.index(text_col)

    def work():
        def step(batch: pa.RecordBatch):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([digest(words(t)) for t in batch.column(at).to_pylist()], pa.binary())], names=[*batch.schema.names, name])

        return step

    marked = pump(docs, T.StructType([*docs.schema.fields, T.StructField(name, T.BinaryType())]), work)
    chosen = stay.select(F.col("id").alias(f"{name}i"), F.col("same").alias(f"{name}s")).distinct()
    on = (F.col(id_col).cast("long") == F.col(f"{name}i")) & (F.col(name) == F.col(f"{name}s"))
    kept = marked.join(chosen, on, "left_semi").dropDuplicates([id_col, name])
    return kept.unionByName(marked.filter(F.col(name).isNull())).select(*docs.columns)


def op9_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return duplicate_classes(spread(spark.read.parquet(f"{sf_dir}/documents.parquet")), size=2)
