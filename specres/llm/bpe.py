"""Byte-level BPE by prefix dynamic programming.

For every prefix of a piece exactly one token can end its encoding: the token t such that the encoding
of the prefix before t ends in a token u and the merges leave (u, t) apart. Storing that last token for
each prefix makes appending bytes exact (nothing stored changes), and after an edit only the prefixes
from the edit on are computed again. A text is cut into pieces by the vocabulary's pattern; pieces are
encoded on their own and results of frequent pieces are remembered in a table of bounded size.

Defined results: a null text counts as empty and has no tokens; any code points are encoded as UTF-8;
repeated rows give repeated results; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
from functools import lru_cache
from itertools import chain

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from specres.llm.common import id_and_text, in_arrow, keep_between_tasks

VOCABULARY = "byte_bpe_50k.tiktoken"
#: Pieces that a worker remembers in each of two generations; token pairs are four times as many.
REMEMBERED = 200_000


class Vocabulary:
    """Ranks of byte strings, and which neighbours the merges leave apart."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.tokens = [b""] * (max(ranks.values(), default=-1) + 1)
        for raw, rank in ranks.items():
            self.tokens[rank] = raw
        # lengths of the tokens that end with two given bytes, longest first
        lengths: dict[bytes, set[int]] = {}
        for raw in ranks:
            if len(raw) > 1:
                lengths.setdefault(raw[-2:], set()).add(len(raw))
        self.lengths = {k: tuple(sorted(v, reverse=True)) for k, v in lengths.items()}
        self._apart: dict[int, bool] = {}
        self._stable: dict[int, bool] = {}

    def merged(self, raw: bytes) -> list[int]:
        """The encoding by merging the pair of lowest rank first; used on a few tokens' bytes only."""
        parts = [raw[i : i + 1] for i in range(len(raw))]
        while len(parts) > 1:
            low, at = min((self.ranks.get(a + b, 1 << 60), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False)))
            if low == 1 << 60:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [self.ranks[p] for p in parts]

    def stable(self, token: int) -> bool:
        got = self._stable.get(token)
        if got is None:
            got = self._stable[token] = self.merged(self.tokens[token]) == [token]
        return got

    def apart(self, left: int, right: int) -> bool:
        got = self._apart.get(left << 32 | right)
        if got is None:
            if len(self._apart) >= 4 * REMEMBERED:
                self._apart.clear()
            got = self._apart[left << 32 | right] = self.merged(self.tokens[left] + self.tokens[right]) == [left, right]
        return got


class Prefixes:
    """The last token of every prefix of one piece."""

    def __init__(self, vocabulary: Vocabulary, raw: bytes = b""):
        self.vocabulary, self.raw, self.last = vocabulary, b"", [-1]
        self.append(raw)

    def append(self, more: bytes) -> None:
        v, raw, last = self.vocabulary, self.raw + more, self.last
        get, lengths, known = v.ranks.get, v.lengths.get, v._apart.get
        for end in range(len(self.raw) + 1, len(raw) + 1):
            for length in lengths(raw[end - 2 : end], ()) if end > 1 else ():
                if length > end:
                    continue
                token = get(raw[end - length : end])
                if token is None:
                    continue
                if length < end:
                    left = last[end - length]
                    fits = known(left << 32 | token)
                    if fits is None:
                        fits = v.apart(left, token)
                else:
                    fits = v.stable(token)
                if fits:
                    last.append(token)
                    break
            else:
                last.append(v.ranks[raw[end - 1 : end]])  # a single byte; one of the candidates always fits
        self.raw = raw

    def replace(self, begin: int, end: int, new: bytes) -> None:
        """Edit bytes begin to end; what is stored for the prefixes before the edit stays."""
        tail = self.raw[end:]
        self.raw, self.last = self.raw[:begin], self.last[: begin + 1]
        self.append(new + tail)

    def ids(self) -> list[int]:
        out, at = [], len(self.raw)
        while at:
            out.append(self.last[at])
            at -= len(self.vocabulary.tokens[self.last[at]])
        return out[::-1]


class Encoder(dict):
    """Piece -> ids, computed when first asked for."""

    def __init__(self, vocabulary: Vocabulary, pattern: str):
        super().__init__()
        self.vocabulary, self.pieces = vocabulary, regex.compile(pattern).findall
        self.older: dict[str, tuple[int, ...]] = {}

    def __missing__(self, piece: str) -> tuple[int, ...]:
        ids = self.older.get(piece)
        if ids is None:
            raw = piece.encode()
            token = self.vocabulary.ranks.get(raw)
            ids = (token,) if token is not None else tuple(Prefixes(self.vocabulary, raw).ids())
        if len(self) >= REMEMBERED:  # what isn't asked for again while the new generation fills is forgotten
            self.older = dict(self)
            self.clear()
        if len(piece) <= 64:
            self[piece] = ids
        return ids

    def encode(self, text: str) -> list[int]:
        return list(chain.from_iterable(map(self.__getitem__, self.pieces(text))))

    def reencode(self, text: str, ids: list[int], begin: int, end: int, new: str) -> tuple[str, list[int]]:
        """The text with code points begin to end replaced, and its ids: pieces that end before the edit keep theirs."""
        kept_chars = kept_ids = 0
        for piece in self.pieces(text[:begin])[:-2]:  # the pattern looks one piece ahead at most
            kept_chars += len(piece)
            kept_ids += len(self[piece])
        edited = text[:begin] + new + text[end:]
        return edited, ids[:kept_ids] + self.encode(edited[kept_chars:])

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.vocabulary.tokens.__getitem__, ids))


@lru_cache(maxsize=4)
def load_vocabulary(path: str) -> Vocabulary:
    with open(path, "rb") as lines:
        return Vocabulary({base64.b64decode(raw): int(rank) for raw, rank in map(bytes.split, lines)})


@lru_cache(maxsize=4)
def encoder(name: str = VOCABULARY, pattern: str | None = None) -> Encoder:
    """``name``: a file's path, or the name of one that the installed public vocabularies have."""
    from specres import _tokenizer_assets

    return Encoder(load_vocabulary(name if "/" in name else _tokenizer_assets.path(name)), pattern or _tokenizer_assets.PATTERN)


def forget() -> None:
    encoder.cache_clear()
    load_vocabulary.cache_clear()


def _encoded(name: str, with_ids: bool):
    def make():
        coder = encoder(name)
        keep_between_tasks("bpe", forget)
        digits = [str(i) for i in range(len(coder.vocabulary.tokens))].__getitem__

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            counts, id_hashes, text_hashes, lists = [], [], [], []
            for text in batch.column("text").to_pylist():
                ids = coder.encode(text)
                counts.append(len(ids))
                id_hashes.append(hashlib.sha256(" ".join(map(digits, ids)).encode()).hexdigest())
                text_hashes.append(hashlib.sha256(coder.decode(ids)).hexdigest())
                if with_ids:
                    lists.append(ids)
            columns = [batch.column("doc_id"), pa.array(counts, pa.int64()), pa.array(id_hashes), pa.array(text_hashes)]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                columns, names = [*columns, pa.array(lists, pa.list_(pa.int32()))], [*names, "ids"]
            return pa.RecordBatch.from_arrays(columns, names=names)

        return one

    return make


def encode_documents(docs: DataFrame, vocabulary: str = VOCABULARY, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, decoded_sha256`` and, if asked for, the ids themselves. No shuffle."""
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return in_arrow(id_and_text(docs, id_col, text_col), _encoded(vocabulary, with_ids), schema, keeps="bpe")
