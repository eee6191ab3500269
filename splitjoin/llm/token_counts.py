"""Token counts by a whole-token shortcut.

The tokenizer file cuts a text into pre-tokens and merges each of them. Offline, every vocabulary entry that
can be a pre-token is encoded alone; those that come back as one token are proven whole. Over a corpus a
pre-token in the proven set counts one; only the others go through the merges, once per distinct string
while they stay in a bounded memo.

Special strings (added tokens) are cut out of the raw text before normalisation and count one each, as the
library does by default; no begin, end or added tokens, no truncation, no padding.

Defined cases: null and empty texts have 0 bytes and 0 tokens; rows are independent, so repeated rows and
repeated ids give repeated results; other columns are ignored; an empty table gives an empty result. A file whose
pattern, normaliser or added tokens work otherwise than this needs is refused when it is loaded.
"""

from __future__ import annotations

import json
import re

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import held, ship_code
from .grouped import slices

#: Distinct chunks that a worker remembers; others are cut and merged again when they come back.
MEMO = 400_000
#: The pattern of the file that the shortcut for ASCII is made for, and that pattern's contractions, letters, digits and signs
#: for ASCII chunks in lower case. A file with another pattern, or one that does not lower ASCII letters alone, goes without the shortcut.
FILE_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
ASCII_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^a-z0-9]+"


class _Memo(dict):
    """A run of bytes without ASCII white space -> its number of tokens."""

    def __init__(self, counted, limit: int = MEMO):
        super().__init__()
        self.counted, self.limit = counted, limit

    def __missing__(self, chunk: bytes) -> int:
        n = self.counted(chunk)
        if len(chunk) <= 64:
            if len(self) >= self.limit:
                self.clear()
            self[chunk] = n
        return n


class ShortcutCounter:
    """Counts the tokens that ``tokenizers`` gives for a word-BPE file with a removing, inverted split.

    White space never belongs to a pre-token, so texts are cut at ASCII white space first and chunks are
    counted alone; the normaliser works letter by letter and cannot join across white space either.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.spec = spec = json.loads(self.tokenizer.to_str())
        steps = spec["pre_tokenizer"]["pretokenizers"]
        if steps[0]["type"] != "Split" or not steps[0]["invert"] or steps[0]["behavior"] != "Removed" or steps[1]["use_regex"]:
            raise ValueError("this counter needs a file whose pre-tokens are the matches of one pattern")
        self.cut = regex.compile(steps[0]["pattern"]["Regex"]).findall
        self.cut_ascii = re.compile(ASCII_PATTERN).findall
        normalizer = self.tokenizer.normalizer
        self.normalize = normalizer.normalize_str if normalizer else str
        printable = "".join(map(chr, range(0x21, 0x7F)))
        self.ascii_fits = steps[0]["pattern"]["Regex"] == FILE_PATTERN and self.normalize(printable) == printable.lower()
        self.merge = self.tokenizer.model.tokenize
        self.letters = {b: c for c, b in _byte_letters().items()}
        if any(t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"] for t in spec["added_tokens"]):
            raise ValueError("this counter needs added tokens that are cut out of the raw text as they stand")
        if any(self.cut(x) != [] or x.split() for x in ("\t", " ", "\n", "\x0b", "\f", "\r")):
            raise ValueError("this counter needs a pattern that leaves white space out")
        added = sorted((t["content"] for t in spec["added_tokens"]), key=len, reverse=True)
        self.added = re.compile(b"|".join(re.escape(a.encode()) for a in added)) if added else None
        self.whole = self.prove()
        self.memo = _Memo(self._chunk)

    def _merged(self, word: str) -> int:
        return len(self.merge(word.encode().decode("latin-1").translate(self.letters)))

    def _chunk(self, chunk: bytes) -> int:
        text = chunk.decode("utf-8")
        words = self.cut_ascii(text.lower()) if self.ascii_fits and text.isascii() else self.cut(self.normalize(text))
        whole = self.whole
        return sum(1 if w in whole else self._merged(w) for w in words)

    def prove(self) -> frozenset[str]:
        """Vocabulary strings that are one pre-token and encode alone as one token."""
        alphabet = _byte_letters()
        end = self.spec["model"]["end_of_word_suffix"] or ""
        words = []
        for entry in self.spec["model"]["vocab"]:
            if end and not entry.endswith(end):
                continue
            letters = entry[: len(entry) - len(end)]
            try:
                word = bytes(alphabet[c] for c in letters).decode("utf-8")
            except (KeyError, UnicodeDecodeError):
                continue
            if word and self.normalize(word) == word and self.cut(word) == [word] and not (self.added and self.added.search(word.encode())):
                words.append(word)
        codes = self.tokenizer.encode_batch(words, add_special_tokens=False)
        return frozenset(w for w, c in zip(words, codes, strict=True) if len(c.ids) == 1)

    def count(self, text: bytes | None) -> int:
        """Tokens of a text in UTF-8."""
        if not text:
            return 0
        get = self.memo.__getitem__
        if self.added is None or not self.added.search(text):
            return sum(map(get, text.split()))
        n, at = 0, 0
        for hit in self.added.finditer(text):
            n += 1 + sum(map(get, text[at : hit.start()].split()))
            at = hit.end()
        return n + sum(map(get, text[at:].split()))


def _byte_letters() -> dict[str, int]:
    """Letter of a byte-level vocabulary -> byte: printable bytes stand for themselves, others follow from 256 on."""
    printable = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(printable)]
    return {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(rest)}


def counter(path: str) -> ShortcutCounter:
    """The worker's counter: it stays from task to task, and goes when another operator needs the room."""
    return held("counter", path, lambda: ShortcutCounter(path))


def token_counts(docs: DataFrame, path: str, limit: int = 2048, id_col: str = "doc_id") -> DataFrame:
    """Per row: id, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > limit)."""
    ship_code(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        count = counter(path).count
        for batch in slices(batches, 1):
            texts = batch.column(1).cast(pa.large_binary()).to_pylist()
            n = [count(t) for t in texts]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array([0 if t is None else len(t) for t in texts], pa.int64()),
                    pa.array(n, pa.int64()),
                    pa.array([x > limit for x in n], pa.bool_()),
                ],
                names=[id_col, "n_bytes", "n_tokens", "over_limit"],
            )

    return docs.select(id_col, "text").mapInArrow(run, f"{id_col} {kind}, n_bytes long, n_tokens long, over_limit boolean")
