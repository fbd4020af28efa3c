"""Byte-level BPE encoding by backtracking, and decoding by an offset table.

Encoder. Of a piece of text, an Aho-Corasick automaton over all tokens gives the longest token that starts at each
byte. From left to right the encoder appends the longest token that may follow the last one; two neighbours are
allowed if merging their bytes would leave both as they are, which a table of token pairs and of each token's last
merge decides. If no shorter prefix token fits either, the last token is taken back and shortened. A position that
proved unreachable is never tried again, so the work is linear, and the outcome is the one that the ordered merges give.

Pieces. The pre-tokenizer never joins characters across white space save one leading space, so a text splits into
units (white space, then the rest) that are encoded alone; a unit's ids are remembered while the memory for them lasts.
A text with white space other than blank and newline takes the whole-text pattern, a text with a special token is cut there first.

Decoder. All tokens' bytes lie in one buffer; an offset table gives each id's place, and a gather copies them.

Defined cases: null or empty text has no ids and decodes to the empty string; repeated rows repeat; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
import re

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: The byte-level pre-tokenizer's pattern.
PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
UNITS = re.compile(r"[ \n]*[^ \n]+|[ \n]+")
#: Units of a generation and pairs of tokens that a worker remembers at most (two generations of units).
UNITS_KEPT, PAIRS = 150_000, 1 << 18
#: White space of either notion (the regex library's or Python's) other than blank and newline.
OTHER_SPACE = re.compile(r"[^\S \n]")


def default_tokenizer() -> str:
    from expectra import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def byte_letters() -> dict[str, int]:
    """The byte that each letter of a byte-level vocabulary file stands for: printable Latin-1 bytes stand for
    themselves, the others follow in order from code point 256."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class Vocabulary:
    """Tokens, merges and special tokens of a byte-level BPE file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        vocab = {bytes(letters[c] for c in t): i for t, i in spec["model"]["vocab"].items() if all(c in letters for c in t)}
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.size = 1 + max([*vocab.values(), *self.special.values()])
        self.tokens: list[bytes] = [b""] * self.size
        for t, i in vocab.items():
            self.tokens[i] = t
        for t, i in self.special.items():
            self.tokens[i] = t.encode()
        self.id_of = vocab
        self.pair: dict[tuple[int, int], int] = {}
        self.rank = [-1] * self.size  # single bytes come before all merges
        self.parts: list[tuple[int, int]] = [(i, i) for i in range(self.size)]
        for rank, merge in enumerate(spec["model"]["merges"]):
            left, right = merge if isinstance(merge, list) else merge.split(" ")
            a, b = (vocab[bytes(letters[c] for c in x)] for x in (left, right))
            joined = vocab[self.tokens[a] + self.tokens[b]]
            self.pair[a, b] = joined
            self.rank[joined] = rank
            self.parts[joined] = (a, b)


class Encoder:
    """Exact BPE of one piece (a stretch of bytes that the pre-tokenizer doesn't split)."""

    def __init__(self, vocab: Vocabulary):
        self.v = vocab
        self.automaton = ahocorasick.Automaton()
        mergeable = [(t, i) for t, i in vocab.id_of.items() if len(t) == 1 or vocab.rank[i] >= 0]
        for t, i in mergeable:
            self.automaton.add_word(t.decode("latin-1"), (len(t), i))
        self.automaton.make_automaton()
        usable = dict(mergeable)
        self.shorter: list[int] = [-1] * vocab.size  # longest proper prefix that is a token
        for t, i in mergeable:
            for n in range(len(t) - 1, 0, -1):
                if (j := usable.get(t[:n])) is not None:
                    self.shorter[i] = j
                    break
        self.known: dict[int, bool] = {}  # by a * size + b

    def compatible(self, a: int, b: int) -> bool:
        """Do tokens a and b stay apart when their joint bytes are merged in rank order?"""
        if (seen := self.known.get(key := a * self.v.size + b)) is None:
            if len(self.known) >= PAIRS:
                self.known.clear()
            seen = self.known[key] = self._compatible(a, b)
        return seen

    def _compatible(self, a: int, b: int) -> bool:
        # Undo merges, latest first, on either side of the border. A merge across the border that ranks before the
        # merge undone last would have happened first.
        rank, parts, pair = self.v.rank, self.v.parts, self.v.pair
        limit = (len(self.v.pair), 1)
        while True:
            across = pair.get((a, b))
            if across is not None and (rank[across], 1) < limit:
                return False
            # At equal rank the right merge was done last, as it stands further right.
            if rank[a] > rank[b]:
                limit, a = (rank[a], 1), parts[a][1]
            elif rank[b] >= 0:
                limit, b = (rank[b], 2), parts[b][0]
            else:
                return True

    def piece(self, raw: bytes) -> list[int]:
        if (whole := self.v.id_of.get(raw)) is not None and (len(raw) == 1 or self.v.rank[whole] >= 0) and self._stays(whole):
            return [whole]
        n, tokens = len(raw), self.v.tokens
        longest = [0] * n
        for end, (size, i) in self.automaton.iter(raw.decode("latin-1")):
            longest[end - size + 1] = i  # later ends are longer
        dead = bytearray(n + 1)
        out: list[int] = []
        at, token = 0, longest[0]
        while at < n or token >= 0:
            last = out[-1] if out else -1
            while token >= 0:
                end = at + len(tokens[token])
                if not dead[end] and (last < 0 or self.compatible(last, token)):
                    out.append(token)
                    at = end
                    token = longest[at] if at < n else -1
                    break
                token = self.shorter[token]
            else:
                if at >= n:
                    break
                if not out:
                    raise ValueError("bytes outside the vocabulary")
                dead[at] = 1
                token = out.pop()
                at -= len(tokens[token])
                token = self.shorter[token]
                continue
            if at >= n:
                break
        return out

    def _stays(self, token: int) -> bool:
        """Is the token what its own bytes merge to?"""
        a, b = self.v.parts[token]
        return a == token and b == token or (self._stays(a) and self._stays(b) and self.compatible(a, b) is False)


class _Units(dict):
    """ids of units as little-endian uint32 bytes, worked out when first asked for."""

    def __init__(self, make, limit: int):
        super().__init__()
        self.make, self.limit = make, limit
        self.older: dict[str, bytes] = {}  # what is still in use comes back from here

    def __missing__(self, unit: str) -> bytes:
        if len(self) >= self.limit:
            self.older = {}  # freed before its successor is built
            self.older.update(self)
            self.clear()
        value = self.older.get(unit)
        if value is None:
            value = self.make(unit)
        if len(unit) <= 64:
            self[unit] = value
        return value


class BpeCodec:
    """Whole texts to ids and back."""

    def __init__(self, path: str | None = None, remember: int = UNITS_KEPT):
        self.vocab = Vocabulary(path or default_tokenizer())
        self.encoder = Encoder(self.vocab)
        self.units = _Units(self._split, remember)
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.vocab.special, key=len, reverse=True))) + ")") if self.vocab.special else None
        self.offsets = np.zeros(self.vocab.size + 1, np.int64)
        np.cumsum([len(t) for t in self.vocab.tokens], out=self.offsets[1:])
        self.buffer = np.frombuffer(b"".join(self.vocab.tokens), np.uint8)

    def _split(self, text: str) -> bytes:
        ids: list[int] = []
        for piece in PIECES.findall(text):
            ids += self.encoder.piece(piece.encode())
        return np.array(ids, "<u4").tobytes()

    def _plain(self, text: str) -> bytes:
        if OTHER_SPACE.search(text):
            return self._split(text)
        return b"".join(map(self.units.__getitem__, UNITS.findall(text)))

    def encode(self, text: str) -> bytes:
        """ids as little-endian uint32 bytes."""
        if self.cut is None or not self.cut.search(text):
            return self._plain(text)
        out = []
        for i, part in enumerate(self.cut.split(text)):
            out.append(np.array([self.vocab.special[part]], "<u4").tobytes() if i % 2 else self._plain(part))
        return b"".join(out)

    def decode(self, ids: np.ndarray) -> bytes:
        """UTF-8 bytes of ids; sequences that are no UTF-8 become U+FFFD."""
        first = self.offsets[ids]
        size = self.offsets[ids.astype(np.int64) + 1] - first
        ends = np.cumsum(size)
        total = int(ends[-1]) if len(ends) else 0
        raw = self.buffer[np.repeat(first - (ends - size), size) + np.arange(total)].tobytes()
        try:
            raw.decode()
            return raw
        except UnicodeDecodeError:
            return raw.decode("utf-8", "replace").encode()


_CODECS: dict[str, BpeCodec] = {}


def codec(path: str) -> BpeCodec:
    """One codec per file and Python worker."""
    if path not in _CODECS:
        _CODECS[path] = BpeCodec(path)
    return _CODECS[path]


def _run(path, id_col, id_type, with_ids):
    fields = [(id_col, id_type), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())]
    schema = pa.schema(fields + [("ids", pa.list_(pa.int32()))] * with_ids)

    def run(batches):
        common.release()
        c = codec(path)
        for batch in common.slices(batches, 200):
            n, ids_sha, text_sha, kept = [], [], [], []
            for text in common.as_text(batch.column(1)):
                raw = c.encode(text)
                ids = np.frombuffer(raw, "<u4")
                n.append(len(ids))
                ids_sha.append(hashlib.sha256(raw).hexdigest())
                text_sha.append(hashlib.sha256(c.decode(ids)).hexdigest())
                if with_ids:
                    kept.append(ids.astype(np.int32))
            columns = [batch.column(0).cast(id_type), pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(text_sha)]
            if with_ids:
                sizes = np.concatenate(([0], np.cumsum([len(x) for x in kept]))).astype(np.int32)
                values = np.concatenate(kept) if kept else np.empty(0, np.int32)
                columns.append(pa.ListArray.from_arrays(pa.array(sizes), pa.array(values, pa.int32())))
            yield pa.record_batch([x.cast(f.type) for x, f in zip(columns, schema)], schema=schema)

    return run


def bpe_round_trip(docs: DataFrame, path: str | None = None, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256[, ids]): each text encoded, and decoded again from its ids."""
    source = docs.select(F.col(id_col).cast("long").alias(id_col), F.col(text_col).cast("string").alias("__text"))
    schema = f"`{id_col}` bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return source.mapInArrow(_run(path or default_tokenizer(), id_col, pa.int64(), with_ids), schema)
