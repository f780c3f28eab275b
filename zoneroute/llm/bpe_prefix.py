"""Byte-level BPE encoding by dynamic programming over prefixes, and decoding.

For each prefix of a piece there is just one token that ends its encoding. ``PrefixTable`` stores that token for every
prefix, so a longer text continues from the stored state (exact appends), and after an edit only the prefixes behind it are
computed anew until the state agrees with the old one. A token may follow another only if merging by rank keeps the two
apart; that is decided from the tokens' merge trees alone (``Vocabulary.compatible``).

Defined results: null or empty text has no tokens; repeated rows are encoded each for itself; columns other than the text
pass through untouched; texts are processed whole, in one linear pass, whatever their length.
"""

from __future__ import annotations

import base64
from collections.abc import Iterable, Iterator
from functools import lru_cache

import ahocorasick
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, StructField, StructType

from zoneroute.llm.arrow_text import slices
from zoneroute.llm.session_io import TEXT_ROWS, documents, stored

_NEVER = 1 << 60
_CACHED_PIECES = 60_000
_CACHED_PAIRS = 150_000
_LONG_TEXT = 1 << 20


class Vocabulary:
    """Tokens by rank, with what is needed to tell which pairs of tokens may stand side by side."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.tokens = {rank: token for token, rank in ranks.items()}
        self.longest = max(map(len, ranks))
        self._halves: dict[int, tuple[int, int] | None] = {}
        self._left: dict[int, list[tuple[int, int]]] = {}
        self._right: dict[int, list[tuple[int, int]]] = {}
        self._pairs: dict[tuple[int, int], bool] = {}
        #: Tokens that no sequence of merges makes; they never occur in an encoding.
        self.unreachable = {rank for rank, token in self.tokens.items() if len(token) > 1 and self.halves(rank) is None}
        self.matcher = ahocorasick.Automaton()
        for token, rank in ranks.items():
            if rank not in self.unreachable:
                self.matcher.add_word(token.decode("latin-1"), (len(token), rank))
        self.matcher.make_automaton()

    @classmethod
    def load(cls, path: str) -> Vocabulary:
        with open(path, "rb") as lines:
            return cls({base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())})

    def halves(self, rank: int) -> tuple[int, int] | None:
        """The two tokens whose merge makes this one; None for a single byte or a token that no merge reaches."""
        if rank not in self._halves:
            token, found = self.tokens[rank], None
            if len(token) > 1:
                parts = [self.ranks[token[i : i + 1]] for i in range(len(token))]
                while len(parts) > 2:
                    joined = [self.ranks.get(self.tokens[a] + self.tokens[b], _NEVER) for a, b in zip(parts, parts[1:])]
                    at = min(range(len(joined)), key=joined.__getitem__)
                    if joined[at] >= rank:
                        break
                    parts[at : at + 2] = [joined[at]]
                found = (parts[0], parts[1]) if len(parts) == 2 else None
            self._halves[rank] = found
        return self._halves[rank]

    def _spine(self, rank: int, side: int) -> list[tuple[int, int]]:
        """Tokens on the outer edge of a merge tree, each with the rank of the merge that consumes it."""
        out, above = [], _NEVER
        node: int | None = rank
        while node is not None:
            out.append((node, above))
            split = self.halves(node)
            above, node = node, split[side] if split else None
        return out

    def compatible(self, before: int, after: int) -> bool:
        """Whether no merge crosses the border between two tokens while they are being built or afterwards."""
        key = (before, after)
        known = self._pairs.get(key)
        if known is None:
            if len(self._pairs) > _CACHED_PAIRS:
                self._pairs.clear()
            if before not in self._right:
                self._right[before] = self._spine(before, 1)
            if after not in self._left:
                self._left[after] = self._spine(after, 0)
            known = True
            for a, a_gone in self._right[before]:
                for b, b_gone in self._left[after]:
                    merged = self.ranks.get(self.tokens[a] + self.tokens[b], _NEVER)
                    # of equal merges the leftmost comes first: the one that consumes a stands left of this one
                    if merged < a_gone and merged <= b_gone and merged < _NEVER:
                        known = False
                        break
                if not known:
                    break
            self._pairs[key] = known
        return known


class PrefixTable:
    """The last token of every prefix of one piece."""

    def __init__(self, vocabulary: Vocabulary, data: bytes = b""):
        self.vocabulary = vocabulary
        self.data = bytearray()
        self.last: list[int] = []
        self.append(data)

    def _last_token(self, data: bytes, end: int, last: list[int]) -> int:
        vocabulary = self.vocabulary
        get, pairs, dead = vocabulary.ranks.get, vocabulary._pairs, vocabulary.unreachable
        for begin in range(max(0, end - vocabulary.longest), end):
            rank = get(data[begin:end])
            if rank is None or rank in dead:
                continue
            if begin == 0:
                return rank
            fits = pairs.get((last[begin - 1], rank))
            if fits or fits is None and vocabulary.compatible(last[begin - 1], rank):
                return rank
        raise ValueError("the vocabulary lacks a single byte")

    def append(self, more: bytes) -> None:
        """Adds bytes at the end; what is stored for shorter prefixes stays valid."""
        self.data += more
        last, vocabulary = self.last, self.vocabulary
        pairs, compatible = vocabulary._pairs.get, vocabulary.compatible
        known = len(last)
        skipped = max(0, known - vocabulary.longest)
        # the automaton names the tokens that end at each byte, longest first
        end, wanted = known + 1, known - skipped
        for at, (size, rank) in vocabulary.matcher.iter(self.data[skipped:].decode("latin-1")):
            if at != wanted or size > end:
                continue
            if size < end:
                before = last[end - size - 1]
                fits = pairs((before, rank))
                if fits is None:
                    fits = compatible(before, rank)
                if not fits:
                    continue
            last.append(rank)
            end += 1
            wanted += 1

    def edit(self, begin: int, end: int, new: bytes) -> int:
        """Replaces bytes [begin, end); returns how many prefixes were computed anew.

        Behind the edit the old tokens return once as many prefixes in a row as the longest token has bytes are unchanged
        and none of their tokens reaches back over the edit.
        """
        tail = self.last[end:]
        self.data[begin:end] = new
        data = bytes(self.data)
        last = self.last[:begin]
        done, same = 0, 0
        for stop in range(begin + 1, len(data) + 1):
            token = self._last_token(data, stop, last)
            last.append(token)
            done += 1
            behind = stop - begin - len(new)
            if behind > 0:
                inside = len(self.vocabulary.tokens[token]) <= behind
                same = same + 1 if inside and tail[behind - 1] == token else 0
                if same >= self.vocabulary.longest:
                    last += tail[behind:]
                    break
        self.last = last
        return done

    def tokens(self) -> list[int]:
        out, end = [], len(self.data)
        while end:
            out.append(self.last[end - 1])
            end -= len(self.vocabulary.tokens[out[-1]])
        return out[::-1]


class _Pieces(dict):
    """Packed ids of each piece; two generations bound its size."""

    def __init__(self, vocabulary: Vocabulary):
        super().__init__()
        self.vocabulary, self.older = vocabulary, {}

    def __missing__(self, piece: str) -> bytes:
        packed = self.older.get(piece)
        if packed is None:
            data = piece.encode("utf-8", "replace")
            rank = self.vocabulary.ranks.get(data)
            ids = [rank] if rank is not None else PrefixTable(self.vocabulary, data).tokens()
            packed = b"".join(i.to_bytes(4, "little") for i in ids)
        if len(piece) < 200:
            if len(self) >= _CACHED_PIECES:
                self.older = dict(self)
                self.clear()
            self[piece] = packed
        return packed


class Codec:
    def __init__(self, path: str, pattern: str):
        self.vocabulary = Vocabulary.load(path)
        self.pattern = regex.compile(pattern)
        self.pieces = _Pieces(self.vocabulary)

    def encode_packed(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if len(text) <= _LONG_TEXT:
            return b"".join(map(self.pieces.__getitem__, self.pattern.findall(text)))
        out = bytearray()  # the matches of a long text are not listed
        for match in self.pattern.finditer(text):
            out += self.pieces[match.group()]
        return bytes(out)

    def release(self) -> None:
        """Forgets what was cached: a worker that goes on to other tasks keeps the vocabulary only."""
        self.pieces.clear()
        self.pieces.older = {}
        self.vocabulary._pairs.clear()
        pa.default_memory_pool().release_unused()

    def decode_packed(self, packed: bytes) -> bytes:
        return b"".join(map(self.vocabulary.tokens.__getitem__, memoryview(packed).cast("I").tolist()))


@lru_cache(maxsize=2)
def codec(path: str, pattern: str) -> Codec:
    return Codec(path, pattern)


def _with_columns(df: DataFrame, source: str, targets: list[str], functions: list, after=None) -> DataFrame:
    """``df`` and binary columns (whose names it must not have), each made from the one before by its function, in runs of rows of bounded size.

    All are made in one pass, so that a task needs one worker with one vocabulary.
    """
    if clash := {t.lower() for t in targets} & {c.lower() for c in df.columns}:
        raise ValueError(f"columns that are there already: {', '.join(sorted(clash))}")
    schema = StructType([*df.schema.fields, *(StructField(t, BinaryType()) for t in targets)])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, source):
            values = batch.column(source).to_pylist()
            columns = []
            for function in functions:
                values = [function(value) for value in values]
                columns.append(pa.array(values, pa.binary()))
            yield pa.RecordBatch.from_arrays([*batch.columns, *columns], [*batch.schema.names, *targets])
        if after:
            after()

    return df.mapInArrow(run, schema)


def encode(df: DataFrame, path: str, pattern: str, text: str = "text", ids: str = "ids") -> DataFrame:
    """Adds the packed ids of each text."""
    return _with_columns(df, text, [ids], [lambda value: codec(path, pattern).encode_packed(value or "")], lambda: codec(path, pattern).release())


def decode(df: DataFrame, path: str, pattern: str, ids: str = "ids", decoded: str = "decoded") -> DataFrame:
    """Adds the bytes that each row of packed ids stands for."""
    return _with_columns(df, ids, [decoded], [lambda value: codec(path, pattern).decode_packed(value or b"")])


def round_trip(df: DataFrame, path: str, pattern: str, text: str = "text", ids: str = "ids", decoded: str = "decoded") -> DataFrame:
    """Adds the packed ids of each text and the bytes decoded from them, under names that ``df`` must not have."""
    steps = [lambda value: codec(path, pattern).encode_packed(value or ""), lambda value: codec(path, pattern).decode_packed(value)]
    return _with_columns(df, text, [ids, decoded], steps, lambda: codec(path, pattern).release())


def public_vocabulary() -> tuple[str, str]:
    from zoneroute import _tokenizer_assets

    return str(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), _tokenizer_assets.PATTERN


def encode_documents(docs: DataFrame) -> DataFrame:
    """doc_id, n_tokens and digests of the ids and of the bytes decoded from them."""
    path, pattern = public_vocabulary()
    coded = round_trip(docs.select("doc_id", "text"), path, pattern).select(
        "doc_id",
        F.expr("octet_length(ids) div 4").cast("long").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )
    return stored(coded, "encoded", TEXT_ROWS)


def op4_prefix_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(documents(spark, sf_dir))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Last pipeline stage: token ids of every kept document and digests of the round trip."""
    return encode_documents(docs)
