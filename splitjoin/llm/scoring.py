"""LM scoring with a weighted backoff automaton.

Tokens are words after A-Z is lower-cased, then one end. The lowest level adds ``ADD`` to every count and has one
slot for all unknown words. Above it every n-gram of two and three tokens of the training texts counts, none is
dropped: after a context seen c times a token has (n + ``PULL`` p) / (c + ``PULL``), where n counts the two
together and p is its probability after the shorter context. Each level sums to 1.

As an automaton, contexts are states and n-grams arcs; a failure arc leads to the context without its first
token and carries the weight PULL / (c + PULL). A score adds up log10 probabilities from left to right.
:class:`Automaton` holds the model of a small corpus in memory. :func:`score_texts` never has the whole of it in
one place: a block of texts holds the states and arcs that its own texts reach, and walks all of them at once.

Texts are read once, into blocks of numbered words. A block names its words, pairs and triples by hashes, sorts
them, and sends them with their counts in training texts to parts by hash range; a part sums what blocks send and
answers each with totals in the order it was asked, so only differences of sorted hashes and small counts are
shuffled, once there and once back. Parts grow in number with the corpus, not in size; no task holds the
vocabulary or the model, and the driver gets sizes only. Names have 56 bits: among 10^11 n-grams one in 700,000
shares its name with another.

Defined cases: a null text is empty and has the end alone; a null id is in the training part; with nothing to
train on every token is unknown; rows are independent, so repeated rows count repeatedly and score equally; a
text is never cut, so a task holds some 50 bytes for each word of the longest one; other columns are ignored;
an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytewords import mix64
from .common import let_go, release, ship_code, written
from .grouped import slices

ADD = 0.1
#: How many observations the shorter context is worth.
PULL = 4.0
#: N-grams of a part, at most some, with repeats in different blocks.
PART_GRAMS = 2_000_000
#: Bytes of text and different words from which a block is full.
BLOCK_BYTES = 16 << 20
BLOCK_WORDS = 600_000
#: Symbols besides words.
END, BEGIN, FIRST_WORD = 0, 1, 2
NAME_BITS = 56
LEVELS = (1, 2, 3)


@dataclass
class Automaton:
    """State 0 is the empty context; ``arcs[state, symbol]`` = (log10 probability, next state); a symbol without an arc there is unknown."""

    unknown: float
    arcs: dict[tuple[int, int], tuple[float, int]] = field(default_factory=dict)
    fail: list[int] = field(default_factory=lambda: [0])
    weight: list[float] = field(default_factory=lambda: [0.0])
    begin: int = 0

    def step(self, state: int, symbol: int) -> tuple[float, int]:
        total = 0.0
        while (arc := self.arcs.get((state, symbol))) is None:
            if not state:
                return total + self.unknown, 0
            total += self.weight[state]
            state = self.fail[state]
        return total + arc[0], arc[1]

    def score(self, symbols: list[int]) -> float:
        state, total = self.begin, 0.0
        for symbol in symbols:
            p, state = self.step(state, symbol)
            total += p
        return total


def build_automaton(single: dict[int, int], pairs: dict[tuple[int, int], int], triples: dict[tuple[int, int, int], int], texts: int) -> Automaton:
    """``single``: counts of all tokens but ``BEGIN``; ``pairs`` and ``triples`` of texts between ``BEGIN`` and ``END``."""
    divisor = sum(single.values()) + ADD * (len(single) + 1)
    m = Automaton(float(np.log10(ADD / divisor)))
    count = {(s,): c for s, c in single.items() if s != END} | {(BEGIN,): texts} | {p: c for p, c in pairs.items() if p[1] != END}
    state_of = {(): 0}
    for context in sorted(count, key=len):
        state_of[context] = len(m.fail)
        m.fail.append(state_of[context[1:]])
        m.weight.append(float(np.log10(PULL / (count[context] + PULL))))
    m.begin = state_of[BEGIN,]

    def p(context: tuple, w: int) -> float:
        if not context:
            return (single.get(w, 0) + ADD) / divisor
        n = (pairs if len(context) == 1 else triples).get((*context, w), 0)
        return (n + PULL * p(context[1:], w)) / (count[context] + PULL)

    for gram in [*((s,) for s in single), *pairs, *triples]:
        follow = next((state_of[c] for c in (gram[-2:], gram[-1:]) if c in state_of), 0)
        m.arcs[state_of[gram[:-1]], gram[-1]] = (float(np.log10(p(gram[:-1], gram[-1]))), follow)
    return m


def _name(word: bytes) -> bytes:
    return hashlib.blake2b(word, digest_size=8).digest()


def read_blocks(docs: DataFrame, held, id_col: str) -> DataFrame:
    """block, ids and held and sizes of its texts, seq (numbers of all words, text after text), names (hashes of the numbered words)."""
    kind = docs.schema[id_col].dataType.simpleString()
    columns = ["block", "ids", "held", "sizes", "seq", "names"]

    def run(batches):
        let_go()
        task, turn, size, some = TaskContext.get().partitionId(), 0, 0, []
        at: defaultdict = defaultdict()
        at.default_factory = at.__len__
        seq: list[np.ndarray] = []

        def block():
            ids, is_held = (pa.concat_arrays([s.column(c) for s in some]) for c in (0, 1))
            ends = pa.array([0, len(ids)], pa.int32())
            sizes = pa.ListArray.from_arrays(ends, pa.array([len(x) for x in seq], pa.int32()))
            lists = [pa.ListArray.from_arrays(ends, x) for x in (ids, is_held)]
            binary = [pa.array([x], pa.binary()) for x in (_planes(np.concatenate(seq)), b"".join(map(_name, at)))]
            out = pa.RecordBatch.from_arrays([pa.array([(task << 24) + turn]), *lists, sizes, *binary], names=columns)
            for x in (at, seq, some):
                x.clear()
            return out

        for batch in slices(batches, 2):
            for i, text in enumerate(batch.column(2).cast(pa.large_binary())):
                raw = (text.as_py() or b"").lower()
                seq.append(np.fromiter(map(at.__getitem__, raw.split()), np.int32))
                some.append(batch.slice(i, 1))
                size += len(raw)
                if size >= BLOCK_BYTES or len(at) >= BLOCK_WORDS:
                    yield block()
                    turn, size = turn + 1, 0
        if some:
            yield block()

    schema = f"block long, ids array<{kind}>, held array<boolean>, sizes array<int>, seq binary, names binary"
    return docs.select(F.col(id_col), held.alias("held"), "text").mapInArrow(run, schema)


def _planes(x: np.ndarray) -> bytes:
    """The bytes of numbers, plane by plane, which compress well."""
    return x.view(np.uint8).reshape(len(x), x.itemsize).T.tobytes()


def _unplaned(raw: bytes, kind) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(size, -1).T).reshape(-1).view(kind)


_CODEC = {"codec": "zstd", "asbytes": True}


def _packed(x: np.ndarray) -> bytes:
    return pa.compress(_planes(x), **_CODEC)


def _unpacked(raw: bytes, n: int, kind) -> np.ndarray:
    return _unplaned(pa.decompress(raw, n * np.dtype(kind).itemsize, **_CODEC), kind)


class Block:
    """The symbols of a block's texts in a row, each text between ``BEGIN`` and ``END``, and the names of its n-grams."""

    def __init__(self, row: pa.RecordBatch | pa.Table):
        self.number = row.column("block")[0].as_py()
        self.sizes = row.column("sizes")[0].values.to_numpy().astype(np.int64) + 2
        self.held = row.column("held")[0].values.to_numpy(zero_copy_only=False).astype(bool)
        self.starts = np.cumsum(self.sizes) - self.sizes
        words = np.ones(int(self.sizes.sum()), bool)
        words[self.starts] = words[self.starts + self.sizes - 1] = False
        self.seq = np.full(len(words), END, np.int32)
        self.seq[self.starts] = BEGIN
        self.seq[words] = _unplaned(row.column("seq")[0].as_py(), np.int32) + FIRST_WORD
        own = np.frombuffer(row.column("names")[0].as_py(), np.uint64)
        self.names = mix64(np.concatenate([np.array([11, 13], np.uint64), own]))

    def grams(self, level: int) -> tuple[np.ndarray, np.ndarray]:
        """(places where n-grams of so many tokens end, names of these n-grams); a single ``BEGIN`` is none."""
        at = self.names[self.seq]
        name = at
        for _ in range(level - 1):
            at, name = at[1:], mix64(name[:-1] * np.uint64(0x9E3779B97F4A7C15) + at[1:])
        places = np.arange(level - 1, len(self.seq))
        inside = places - np.repeat(self.starts, self.sizes)[level - 1 :] >= max(1, level - 1)
        return places[inside], name[inside] >> np.uint64(64 - NAME_BITS)


def _cuts(names: np.ndarray, parts: int) -> np.ndarray:
    """Where the sorted names of each part begin."""
    part = (names >> np.uint64(NAME_BITS - 32)) * np.uint64(parts) >> np.uint64(32)
    return np.searchsorted(part, np.arange(parts + 1, dtype=np.uint64))


_SENT = "part long, block long, " + ", ".join(f"n{i} int, names{i} binary, counts{i} binary" for i in LEVELS)
_TOTALS = "part long, block long, kinds long, " + ", ".join(f"n{i} int, totals{i} binary" for i in LEVELS)


def _table(rows: list[tuple], schema: str) -> pa.Table:
    types = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    fields = [f.split() for f in schema.split(", ")]
    columns = zip(*rows, strict=True) if rows else [[]] * len(fields)
    return pa.table({f: pa.array(list(c), types[t]) for (f, t), c in zip(fields, columns, strict=True)})


def _sent(blocks: DataFrame, parts: int) -> DataFrame:
    """A block's n-grams and their counts in training texts, cut by part."""

    def run(batches):
        let_go()
        for batch in batches:
            for i in range(batch.num_rows):
                block = Block(batch.slice(i, 1))
                outside = np.repeat(block.held, block.sizes)
                rows: list[list] = [[p, block.number] for p in range(parts)]
                for level in LEVELS:
                    places, names = block.grams(level)
                    marked = np.sort(names << np.uint64(1) | outside[places])
                    names = marked >> np.uint64(1)
                    first = np.flatnonzero(np.concatenate([[True], names[1:] != names[:-1]]))
                    counts = np.add.reduceat(marked & np.uint64(1) == 0, first, dtype=np.int32)
                    names = names[first]
                    cuts = _cuts(names, parts).tolist()
                    for row, a, b in zip(rows, cuts[:-1], cuts[1:], strict=True):
                        row += [b - a, _packed(np.diff(names[a:b], prepend=np.uint64(0))), _packed(counts[a:b])]
                yield from _table([tuple(r) for r in rows if r[2] or r[5] or r[8]], _SENT).to_batches()

    return blocks.mapInArrow(run, _SENT)


def _summed(rows: pa.Table) -> pa.Table:
    """Answers to what the blocks of one part sent: totals of every n-gram, and how many words training texts have."""
    part, blocks = rows.column("part")[0].as_py(), rows.column("block").to_pylist()
    out: list[list] = [[part, b, 0] for b in blocks]
    for level in LEVELS:
        sizes = rows.column(f"n{level}").to_pylist()
        raw = zip(rows.column(f"names{level}").to_pylist(), rows.column(f"counts{level}").to_pylist(), sizes, strict=True)
        names, counts = zip(*((np.cumsum(_unpacked(x, n, np.uint64), dtype=np.uint64), _unpacked(c, n, np.int32)) for x, c, n in raw), strict=True)
        names, counts = np.concatenate(names), np.concatenate(counts)
        order = np.argsort(names, kind="stable")
        ranked = names[order]
        first = np.flatnonzero(np.concatenate([[len(ranked) > 0], ranked[1:] != ranked[:-1]]))
        sums = np.add.reduceat(counts[order].astype(np.int64), first) if len(first) else np.zeros(0, np.int64)
        totals = np.empty(len(names), np.int64)
        totals[order] = np.repeat(sums, np.diff(np.append(first, len(ranked))))
        if level == 1:
            out[0][2] = int((sums > 0).sum())
        ends = np.cumsum(sizes).tolist()
        for row, n, b in zip(out, sizes, ends, strict=True):
            row += [n, _packed(totals[b - n : b])]
    return _table([tuple(r) for r in out], _TOTALS)


def _scores(blocks: DataFrame, totals: DataFrame, texts: int, tokens: int, kinds: int, id_col: str, kind: str) -> DataFrame:
    def score(row: pa.Table, answers: pa.Table) -> pa.Table:
        block = Block(row)
        order = np.argsort(answers.column("part").to_numpy())
        divisor = tokens + ADD * (kinds + 1)

        def counts(level: int) -> np.ndarray:
            """Training count of the n-gram that ends at each place; 0 where none does."""
            raw, n = answers.column(f"totals{level}"), answers.column(f"n{level}").to_numpy()
            held = np.concatenate([np.zeros(0, np.int64), *(_unpacked(raw[i].as_py(), int(n[i]), np.int64) for i in order.tolist())])
            places, names = block.grams(level)
            out = np.zeros(len(block.seq), np.int64)
            out[places] = held[np.unique(names, return_inverse=True)[1]]
            return out

        seen = counts(1)
        known = (seen > 0).astype(np.int64)
        p = (seen + ADD) / divisor
        base = np.log10(p)
        base[block.starts] = 0.0
        seen[block.starts] = texts
        pairs = counts(2)
        p[1:] = (pairs[1:] + PULL * p[1:]) / (seen[:-1] + PULL)
        first = np.zeros(len(p), bool)
        first[block.starts] = first[block.starts + 1] = True  # nothing but a begin before: no triple ends here
        triples = counts(3)
        longer = (triples[1:] + PULL * p[1:]) / (pairs[:-1] + PULL)
        p[1:] = np.where(first[1:], p[1:], longer)
        full = np.log10(p)
        full[block.starts] = 0.0
        n = len(block.sizes)
        return pa.table(
            {
                id_col: row.column("ids").combine_chunks().values, "held_out": pa.array(block.held), "n_tokens": pa.array(block.sizes - 1),
                "n_known": pa.array(np.add.reduceat(known, block.starts)), "train_tokens": pa.array([tokens] * n, pa.int64()),
                "base_score": pa.array(np.add.reduceat(base, block.starts)), "score": pa.array(np.add.reduceat(full, block.starts)),
            }
        )

    return blocks.groupBy("block").cogroup(totals.groupBy("block")).applyInArrow(
        score, f"{id_col} {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    )


def score_texts(docs: DataFrame, held, id_col: str = "doc_id") -> DataFrame:
    """id, held_out, n_tokens, n_known, train_tokens, base_score, score for every row; learns where ``held`` is false."""
    spark = docs.sparkSession
    ship_code(spark)
    blocks = written(read_blocks(docs, held, id_col), "blocks")
    each = blocks.select(F.explode(F.arrays_zip("held", "sizes")).alias("x")).select("x.held", "x.sizes")
    sizes = {r.held: (r.texts, r.words) for r in each.groupBy("held").agg(F.count(F.lit(1)).alias("texts"), F.sum("sizes").alias("words")).collect()}
    texts, tokens = sizes.get(False, (0, 0))[0], sum(sizes.get(False, (0, 0)))
    parts = 2 * sum(map(sum, sizes.values())) // PART_GRAMS + 1
    totals = written(_sent(blocks, parts).groupBy("part").applyInArrow(_summed, _TOTALS), "totals")
    release(spark)
    kinds = totals.agg(F.sum("kinds")).collect()[0][0] or 0
    return _scores(blocks, totals.drop("kinds"), texts, tokens, kinds, id_col, docs.schema[id_col].dataType.simpleString())
