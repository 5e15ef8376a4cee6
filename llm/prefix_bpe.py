"""Byte-level BPE by prefix dynamic programming, exact under appends and edits.

For each byte prefix of a piece the table holds the one token that can end its encoding: a token t
ends the prefix of n bytes if t is its last len(t) bytes and t may follow the last token of the
prefix without those bytes, that is, if merging the two tokens' bytes gives back exactly those two.
Only one candidate qualifies, so the table is unique, and reading it backwards gives the encoding.
A prefix's entry never depends on later bytes: appending extends the table, and an edit keeps the
entries before it.

Texts are split by a pattern first and each match is encoded separately. `EditableText` keeps the
matches with their tables, and re-splits from a few matches before an edit until a new boundary
falls on an old one.

Defined cases: null and empty texts have no ids; every byte is a token, so every text has an
encoding; lone very long matches are encoded in time linear in their length (times the longest
token); ties cannot arise, since the last token of a prefix is unique; repeated rows get equal ids;
only the id and the text are read, so other columns may have any name.
"""

from __future__ import annotations

import base64
import struct
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .spark_util import documents, keyed, map_batches

#: Distinct matches, token pairs and first bytes whose results one process keeps; then it starts afresh (of matches it keeps two such generations).
KEPT_MATCHES, KEPT_PAIRS, KEPT_HEADS = 250_000, 400_000, 100_000


class PrefixBpe:
    """A rank table (bytes to id) with the tables of prefixes."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.tokens = {i: t for t, i in ranks.items()}
        self.longest = max(map(len, ranks))
        self._follows: dict[int, bool] = {}
        self._lengths = self._lengths_by_suffix(ranks)
        self._heads: dict[bytes, list[int]] = {}
        self._reachable = {i: self.merged(t) == [i] for t, i in ranks.items()}

    @staticmethod
    def _lengths_by_suffix(ranks: dict[bytes, int]) -> dict[bytes, tuple[int, ...]]:
        """For each end of up to 3 bytes of a token: the lengths, longest first, of the tokens that can end a text with that end."""
        ends: dict[bytes, set[int]] = {}
        for token in ranks:
            ends.setdefault(token[-3:], set()).add(len(token))
        for end in sorted(ends, key=len):
            for shorter in (end[1:], end[2:]):
                if shorter:
                    ends[end] |= {n for n in ends.get(shorter, ()) if n <= 2}
        return {end: tuple(sorted(lengths, reverse=True)) for end, lengths in ends.items()}

    def merged(self, data: bytes) -> list[int]:
        """Plain merging, least rank first, leftmost among equals: the definition that the tables agree with. For short data."""
        parts = [data[i : i + 1] for i in range(len(data))]
        rank = self.ranks.get
        while len(parts) > 1:
            least, at = min(((rank(a + b, 1 << 60), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False))))
            if least == 1 << 60:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [self.ranks[p] for p in parts]

    def follows(self, before: int, token: int) -> bool:
        """Whether the two tokens stay apart when their bytes are merged together."""
        key = before << 32 | token
        known = self._follows.get(key)
        if known is None:
            if len(self._follows) >= KEPT_PAIRS:
                self._follows.clear()
            known = self._follows[key] = self.merged(self.tokens[before] + self.tokens[token]) == [before, token]
        return known

    def table(self, data: bytes, known: list[int] | None = None) -> list[int]:
        """The last token of every prefix of data; known: the table of some first bytes of it."""
        last = list(known or ())
        rank, lengths, follows, reachable = self.ranks.get, self._lengths, self._follows.get, self._reachable
        for end in range(len(last) + 1, len(data) + 1):
            tail = data[end - 3 : end] if end > 2 else data[:end]
            for length in lengths.get(tail) or lengths.get(tail[-2:]) or (1,):
                if length > end:
                    continue
                token = rank(data[end - length : end])
                if token is None:
                    continue
                if length == end:
                    fits = reachable[token]
                else:
                    before = last[end - length - 1]
                    fits = follows(before << 32 | token)
                    if fits is None:
                        fits = self.follows(before, token)
                if fits:
                    last.append(token)
                    break
            else:
                raise ValueError("the ranks give this prefix no encoding")
        return last

    def table_from_head(self, data: bytes) -> list[int]:
        """The table of data, starting from the kept table of its first bytes."""
        head = data[:5]
        known = self._heads.get(head)
        if known is None:
            if len(self._heads) >= KEPT_HEADS:
                self._heads.clear()
            known = self._heads[head] = self.table(head)
        return self.table(data, known)

    def read(self, last: list[int]) -> list[int]:
        """The encoding that a table holds."""
        ids, end = [], len(last)
        while end:
            ids.append(last[end - 1])
            end -= len(self.tokens[last[end - 1]])
        return ids[::-1]

    def encode(self, data: bytes) -> list[int]:
        return self.read(self.table_from_head(data))

    def decode(self, ids) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


class EditableText:
    """A text whose encoding follows appends and edits exactly, redoing only what is near."""

    #: An appended character can change so many matches before it: a contraction such as 'll spans two at most.
    BACK = 4

    def __init__(self, codec: PrefixBpe, pattern: str, text: str = ""):
        import regex

        self.codec, self.pattern, self.text = codec, regex.compile(pattern), ""
        self.starts: list[int] = []
        self.tables: list[list[int]] = []
        self.redone = 0
        self.replace(0, 0, text)

    def append(self, more: str) -> None:
        self.replace(len(self.text), len(self.text), more)

    def replace(self, begin: int, end: int, new: str) -> None:
        """Put new in place of the characters begin to end."""
        import bisect

        old, shift = self.text, len(new) - (end - begin)
        first = max(0, bisect.bisect_right(self.starts, begin) - self.BACK)
        place = self.starts[first] if first < len(self.starts) else 0
        self.text = old[:begin] + new + old[end:]
        boundaries = {s + shift: i for i, s in enumerate(self.starts) if s >= end and i >= first}
        starts, tables, rest = [], [], len(self.starts)
        for m in self.pattern.finditer(self.text, place):
            if m.start() >= begin + len(new) and m.start() in boundaries:
                rest = boundaries[m.start()]
                break
            data = m.group().encode()
            near = first + len(starts)
            known: list[int] = []
            if near < len(self.starts) and self.starts[near] == m.start():
                was = old[self.starts[near] : self.starts[near + 1] if near + 1 < len(self.starts) else len(old)].encode()
                same = next((i for i, (a, b) in enumerate(zip(was, data, strict=False)) if a != b), min(len(was), len(data)))
                known = self.tables[near][:same]
            self.redone += len(data) - len(known)
            starts.append(m.start())
            tables.append(self.codec.table(data, known))
        self.starts[first:] = starts + [s + shift for s in self.starts[rest:]]
        self.tables[first:] = tables + self.tables[rest:]

    def ids(self) -> list[int]:
        return [i for t in self.tables for i in self.codec.read(t)]


class _Kept(dict):
    """Little-endian ids of matches, computed when first asked for. When full, it becomes the older generation, from which what is asked for again returns."""

    def __init__(self, codec: PrefixBpe):
        super().__init__()
        self.codec = codec
        self.older: dict[str, bytes] = {}

    def __missing__(self, match: str) -> bytes:
        ids = self.older.get(match)
        if ids is None:
            found = self.codec.encode(match.encode())
            ids = struct.pack(f"<{len(found)}I", *found)
        if len(match) <= 48:
            if len(self) >= KEPT_MATCHES:
                self.older = dict(self)
                self.clear()
            self[match] = ids
        return ids


def _ranks(path: str) -> dict[bytes, int]:
    """The rank file at path: a base64 token and its rank in each line."""
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}


@lru_cache(maxsize=2)
def codec(path: str) -> PrefixBpe:
    return PrefixBpe(_ranks(path))


@lru_cache(maxsize=2)
def _tokens(path: str) -> dict[int, bytes]:
    """All that decoding needs, so that its workers keep none of the encoder's tables."""
    return {rank: token for token, rank in _ranks(path).items()}


@lru_cache(maxsize=2)
def _text_encoder(path: str, pattern: str):
    import regex

    return regex.compile(pattern).findall, _Kept(codec(path)).__getitem__, codec(path)


def encode_column(docs: DataFrame, vocabulary: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids: the ids as little-endian unsigned 32-bit integers."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        split, of, _ = _text_encoder(vocabulary, pattern)
        ids = [b"".join(map(of, split(t.as_py()))) for t in batch.column("text")]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(ids, pa.binary())], names=["doc_id", "ids"])

    return map_batches(keyed(docs, id_col, text_col), run, "doc_id long, ids binary")


def decode_column(encoded: DataFrame, vocabulary: str) -> DataFrame:
    """doc_id, ids, bytes: what the ids stand for."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        tokens = _tokens(vocabulary).__getitem__
        out = [b"".join(map(tokens, np.frombuffer(x.as_py(), "<u4").tolist())) for x in batch.column("ids")]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("ids"), pa.array(out, pa.binary())], names=["doc_id", "ids", "bytes"])

    return map_batches(encoded, run, "doc_id long, ids binary, bytes binary")


def op3_prefix_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from llm import _tokenizer_assets
    from pyspark.sql import functions as F

    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    both = decode_column(encode_column(documents(spark, sf_dir), path, _tokenizer_assets.PATTERN), path)
    return both.select("doc_id", (F.length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("bytes", 256).alias("decoded_sha256"))
