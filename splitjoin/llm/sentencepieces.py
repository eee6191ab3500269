"""SentencePiece encoding and decoding by a streaming Viterbi over merge-compatible pieces.

The file's model merges neighbouring symbols, best piece first. A row of pieces is its result exactly when
every two neighbours are compatible: merging their joined characters gives the two pieces back. So each
prefix of a text has one surviving last piece, found from the prefixes up to the longest piece before it:
a Viterbi lattice with one backpointer a position, whose window is the longest piece; an automaton over all
pieces finds those that end at a position. Paths that later positions can still extend end in that window; as soon as all of them run through one boundary, the ids
before it are committed and their states dropped. Memory does not grow with the text.

No piece continues from a letter into a white-space mark and none holds a line's end beside another character
(both checked when a file is loaded), so every such place is a boundary of all paths; texts are cut there, and
equal segments go through the lattice once while a worker remembers them. Characters outside the vocabulary are
spelled in byte pieces.

White space and a leading mark follow the file's normaliser: identity, a mark before the text, spaces become
marks. Decoding joins pieces and bytes, turns marks to spaces and drops the leading one; a text with the mark
character itself comes back with a space.

Defined cases: null and empty texts have no ids and decode to an empty text; rows are independent, so
repeated rows give repeated results; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, IntegerType, LongType, StringType

from .common import added, held, ship_code, with_text
from .grouped import slices

MARK = "▁"
#: Characters held from which a common boundary is looked for.
STRIDE = 64
#: What a worker remembers of the latest segments and pairs of pieces, twice over.
REMEMBERED_SEGMENTS = 150_000
REMEMBERED_PAIRS = 150_000
#: Rows whose texts are decoded at once.
DECODED_ROWS = 256
_SEGMENT = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")


class _Recent(dict):
    """Remembers what was made lately: at ``limit`` what is held becomes old, and what is old and not asked for again goes."""

    def __init__(self, made, limit: int):
        super().__init__()
        self.made, self.limit, self.old = made, limit, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.made(key)
        if len(self) >= self.limit:
            self.old = dict(self)
            self.clear()
        self[key] = value
        return value


class Codec:
    """Ids of a SentencePiece merge model with byte fallback."""

    def __init__(self, path: str):
        import ahocorasick
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        self.rank: dict[str, float] = {}
        self.id_of: dict[str, int] = {}
        self.raw: list[bytes] = []
        self.bytes_at: dict[int, int] = {}
        for i in range(sp.get_piece_size()):
            piece = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.bytes_at[int(piece[3:5], 16)] = i
                self.raw.append(bytes([int(piece[3:5], 16)]))
            elif sp.is_control(i) or sp.is_unknown(i):
                self.raw.append(b"")
            else:
                self.raw.append(piece.encode())
                self.id_of[piece] = i
                self.rank[piece] = -sp.get_score(i)
        if len(self.bytes_at) != 256:
            raise ValueError("the file has no byte pieces")
        self.longest = max(map(len, self.id_of))
        self.cuts = not any(MARK in p.lstrip(MARK) for p in self.id_of)
        self.line_cuts = not any("\n" in p for p in self.id_of if len(p) > 1)
        self.parts: dict[str, tuple[str, str]] = {}
        self.ends = ahocorasick.Automaton()
        for piece in self.id_of:
            split = self._last_merge(piece)
            if split is not None:
                self.parts[piece] = split
                if len(piece) > 1:
                    self.ends.add_word(piece, (len(piece), piece))
        self.ends.make_automaton()
        self.fits = _Recent(lambda pair: self._compatible(*pair), REMEMBERED_PAIRS)
        self.known = _Recent(self._segment_ids, REMEMBERED_SEGMENTS)
        self.word = _Recent(lambda w: self._segment_ids(MARK + w), REMEMBERED_SEGMENTS)
        self.line_end = self._segment_ids("\n")

    def merged(self, text: str) -> list[str]:
        """The definition: merge the best neighbouring pair, leftmost first, until none is a piece."""
        parts = list(text)
        while len(parts) > 1:
            ranked = [(self.rank.get(a + b, float("inf")), i) for i, (a, b) in enumerate(zip(parts[:-1], parts[1:], strict=True))]
            best, i = min(ranked)
            if best == float("inf"):
                break
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return parts

    def _last_merge(self, piece: str) -> tuple[str, str] | None:
        """The two halves whose merge makes a piece; ("", "") for one character; None if merging never gives it."""
        parts = list(piece)
        if len(parts) == 1:
            return "", ""
        while len(parts) > 2:
            ranked = [(self.rank.get(a + b, float("inf")), i) for i, (a, b) in enumerate(zip(parts[:-1], parts[1:], strict=True))]
            best, i = min(ranked)
            if best == float("inf"):
                return None
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return parts[0], parts[1]

    def _compatible(self, left: str, right: str) -> bool:
        """Whether no merge across the border comes before both pieces are complete.

        Runs time backwards: of the two symbols at the border the one made later is taken apart, and each
        pair of symbols that stand there together must not make a piece before one of them is used up.
        """
        rank, parts = self.rank, self.parts
        if left not in parts or right not in parts:
            return True
        left_used = right_used = float("inf")
        while True:
            across = rank.get(left + right)
            if across is not None and across < left_used and across <= right_used:
                return False
            a, b = parts[left][1], parts[right][0]
            if a and (not b or rank[left] > rank[right]):
                left_used, left = rank[left], a
            elif b:
                right_used, right = rank[right], b
            else:
                return True

    def _spelled(self, piece: str) -> list[int]:
        i = self.id_of.get(piece)
        return [i] if i is not None else [self.bytes_at[b] for b in piece.encode()]

    def stream(self, chunks):
        """Ids of a segment that comes in chunks of characters, each as soon as it is certain.

        An automaton over all pieces names those that end at a position, longest first. After a chunk every prefix
        has its last piece; pieces yet to come start within the longest piece's length of its end. Ids before the
        one boundary that all paths to these starts have in common leave the window.
        """
        fits = self.fits
        text, start, last = "", [0], [None]  # backpointer and last piece of each prefix of what is held
        for chunk in chunks:
            again = max(0, len(text) - self.longest + 1)  # pieces that end in the chunk may start before it
            text += chunk
            start += [0] * len(chunk)
            last += [None] * len(chunk)
            for end, (size, piece) in self.ends.iter(text[again:] if again else text):
                end += 1 + again
                if last[end] is None:
                    at = end - size
                    before = last[at]
                    if before is None and at:
                        start[at] = at - 1
                        before = last[at] = text[at - 1]
                    if before is None or fits[before, piece]:
                        start[end], last[end] = at, piece
            if len(text) > STRIDE:
                border = self._common(text, start, last)
                if border:
                    yield from self._path(text, start, last, border)
                    text, start, last = text[border:], [x - border for x in start[border:]], last[border:]
        yield from self._path(text, start, last, len(text))

    def _common(self, text: str, start: list[int], last: list) -> int:
        """The last boundary that the paths to all starts of later pieces go through; it has a last piece."""
        live = set(range(max(0, len(text) - self.longest + 1), len(text) + 1))
        while len(live) > 1:
            top = max(live)
            live.discard(top)
            live.add(top - 1 if last[top] is None else start[top])
        (border,) = live
        if border and last[border] is None:
            start[border], last[border] = border - 1, text[border - 1]
        return border

    def _path(self, text: str, start: list[int], last: list, upto: int) -> list[int]:
        out = []
        while upto:
            if last[upto] is None:
                out.append(text[upto - 1])
                upto -= 1
            else:
                out.append(last[upto])
                upto = start[upto]
        return [i for piece in reversed(out) for i in self._spelled(piece)]

    def _segment_ids(self, s: str) -> bytes:
        i = self.id_of.get(s)
        if i is not None and s in self.parts:
            return array("i", [i]).tobytes()
        return array("i", self.stream((s[i : i + 4096] for i in range(0, len(s), 4096)) if len(s) > 4096 else (s,))).tobytes()

    def _line(self, line: str, first: bool) -> list[bytes]:
        """Ids of a line's segments; before the first one of a text stands a mark."""
        words = line.split(" ")
        if "" in words:
            line = line.replace(" ", MARK)
            return list(map(self.known.__getitem__, _SEGMENT.findall(MARK + line if first else line)))
        head = (self.word if first else self.known)[words[0]]
        return [head, *map(self.word.__getitem__, words[1:])]

    def encode(self, text: str | None) -> bytes:
        """Ids as 32-bit numbers in machine order."""
        if not text:
            return b""
        if not self.cuts:
            return self._segment_ids(MARK + text.replace(" ", MARK))
        if MARK in text or not self.line_cuts:
            return b"".join(map(self.known.__getitem__, _SEGMENT.findall(MARK + text.replace(" ", MARK))))
        lines = text.split("\n")
        out = self._line(lines[0], True)
        for line in lines[1:]:
            out.append(self.line_end)
            if line:
                out += self._line(line, False)
        return b"".join(out)

    def decode(self, ids) -> str:
        joined = b"".join(map(self.raw.__getitem__, ids))
        text = joined.decode("utf-8", "replace").replace(MARK, " ")
        return text[1:] if text[:1] == " " else text


def codec(path: str) -> Codec:
    """The worker's codec: it stays from task to task, and goes when another operator needs the room."""
    return held("codec", path, lambda: Codec(path))


def encode_texts(docs: DataFrame, path: str, keep: list[str], name: str = "ids") -> DataFrame:
    """The columns ``keep`` of ``docs`` and their texts' ids as a column ``name``."""
    ship_code(docs.sparkSession)
    schema = added(docs, keep, **{name: ArrayType(IntegerType())})
    rows, place = with_text(docs, keep)
    kept = len(keep)

    def run(batches):
        encode = codec(path).encode
        for batch in slices(batches, place):
            blobs = [encode(t.as_py()) for t in batch.column(place)]
            offsets = np.concatenate([[0], np.cumsum([len(b) // 4 for b in blobs])]).astype(np.int32)
            ids = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(blobs), np.int32)))
            yield pa.RecordBatch.from_arrays([*batch.columns[:kept], ids], names=schema.names)

    return rows.mapInArrow(run, schema)


def decode_ids(rows: DataFrame, path: str, keep: list[str]) -> DataFrame:
    """The columns ``keep`` of ``rows`` and text, decoded from its column ids."""
    ship_code(rows.sparkSession)
    schema = added(rows, keep, text=StringType())

    def run(batches):
        decode = codec(path).decode
        for batch in batches:
            for at in range(0, batch.num_rows, DECODED_ROWS):
                some = batch.slice(at, DECODED_ROWS)
                texts = [decode(i.as_py() or []) for i in some.column(some.num_columns - 1)]
                yield pa.RecordBatch.from_arrays([*some.columns[:-1], pa.array(texts, pa.string())], names=schema.names)

    return rows.select(*keep, F.col("ids").alias("_ids")).mapInArrow(run, schema)


def encoding_report(docs: DataFrame, path: str, id_col: str = "doc_id") -> DataFrame:
    """id, n_bytes, n_tokens, ids_sha256 (of the ids as little-endian 32-bit numbers), round_trip."""
    ship_code(docs.sparkSession)
    schema = added(docs, [id_col], n_bytes=LongType(), n_tokens=LongType(), ids_sha256=StringType(), round_trip=BooleanType())

    def run(batches):
        c = codec(path)
        for batch in slices(batches, 1):
            rows = []
            for text in batch.column(1):
                text = text.as_py() or ""
                ids = np.frombuffer(c.encode(text), np.int32)
                back = c.decode(ids.tolist())
                rows.append((len(text.encode()), len(ids), hashlib.sha256(ids.astype("<i4").tobytes()).hexdigest(), back == text.replace(MARK, " ")))
            n, t, h, b = zip(*rows, strict=True) if rows else ([], [], [], [])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(t, pa.int64()), pa.array(h, pa.string()), pa.array(b, pa.bool_())],
                names=schema.names,
            )

    return docs.select(id_col, "text").mapInArrow(run, schema)
