"""Byte-level BPE by dynamic programming over prefixes.

For every byte prefix of a piece there is one last token that the greedy merge order would leave at
its end.  It is the token t whose bytes end the prefix, such that the last token p of what stands
before it and t stay apart when p and t alone are merged.  Keeping that token per prefix makes an
append cost only the new bytes, and an edit only the bytes near it.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterable
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.files import read_whole
from .common import short_batches, worker_state

#: Distinct pieces kept by a Python worker between batches, and the longest of them in bytes.
CACHE_PIECES, LONG_PIECE = 900_000, 64


def load_ranks(path: str) -> dict[bytes, int]:
    """Ranks of a .tiktoken file: base64 bytes and a number on each line."""
    ranks = {}
    for line in read_whole(path).splitlines():
        if line.strip():
            token, rank = line.split()
            ranks[base64.b64decode(token)] = int(rank)
    return ranks


#: First code point past which regular-expression engines may class letters and numbers differently.
UNSETTLED = 0x250


def splitter(pattern: str):
    """Function that cuts a text into pieces, with white space as Unicode's property.

    Texts below ``UNSETTLED`` go to the standard engine, the classes spelled out: it is twice as fast.
    """
    import re

    import regex

    full = regex.compile(pattern.replace(r"\s", r"\p{White_Space}").replace(r"\S", r"\P{White_Space}"))
    chars = "".join(map(chr, range(UNSETTLED)))

    def spelled(name: str) -> str:
        runs = regex.finditer(rf"[\p{{{name}}}]+", chars)
        return "".join(f"{re.escape(r[0][0])}-{re.escape(r[0][-1])}" for r in runs)

    letters, numbers, blanks = spelled("L"), spelled("N"), spelled("White_Space")
    short = pattern.replace(r"[^\s\p{L}\p{N}]", f"[^{blanks}{letters}{numbers}]").replace(r"\p{L}", f"[{letters}]").replace(r"\p{N}", f"[{numbers}]")
    short = short.replace(r"\S", f"[^{blanks}]").replace(r"\s", f"[{blanks}]")
    if r"\p" in short or r"\P" in short:
        return full.findall
    quick, unsettled = re.compile(short).findall, re.compile(f"[^\x00-{chr(UNSETTLED - 1)}]").search

    def cut(text: str) -> list[str]:
        return full.findall(text) if unsettled(text) else quick(text)

    cut.settled = quick  # for texts known to lie below UNSETTLED
    return cut


class PrefixEncoder:
    """Encoder and decoder for one rank table."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.bytes_of = {rank: token for token, rank in ranks.items()}
        self.longest = max(map(len, ranks))
        self._apart: dict[int, bool] = {}
        self._alone: dict[int, bool] = {}
        self._edges: dict[int, tuple] = {}
        #: A token ranks above the tokens it is made of, so merges go in order of rank.
        self.in_order = True

    def merge(self, piece: bytes, down_to: int = 1) -> list[int]:
        """Tokens left when the best-ranked neighbours are joined until none (or ``down_to`` parts) can be."""
        parts = [piece[i : i + 1] for i in range(len(piece))]
        while len(parts) > down_to:
            options = [(self.ranks.get(a + b), i) for i, (a, b) in enumerate(zip(parts, parts[1:]))]
            best = min((o for o in options if o[0] is not None), default=None)
            if best is None:
                break
            parts[best[1] : best[1] + 2] = [parts[best[1]] + parts[best[1] + 1]]
        return [self.ranks[p] for p in parts]

    def stays(self, token: int) -> bool:
        """Whether the token's own bytes merge into it."""
        if token not in self._alone:
            self._alone[token] = self.merge(self.bytes_of[token]) == [token]
        return self._alone[token]

    def edges(self, token: int) -> tuple[list[bytes], list[bytes]]:
        """Parts that stand at the token's left and right end while it is being merged, smallest first."""
        if token not in self._edges:
            if len(self.bytes_of[token]) == 1:
                self._edges[token] = ([self.bytes_of[token]], [self.bytes_of[token]])
            else:
                left, right = self.merge(self.bytes_of[token], down_to=2)
                self.in_order &= left < token and right < token
                self._edges[token] = (self.edges(left)[0] + [self.bytes_of[token]], self.edges(right)[1] + [self.bytes_of[token]])
        return self._edges[token]

    def apart(self, left: int, right: int) -> bool:
        """Whether two neighbouring tokens survive side by side.

        Merges go in order of rank, so only the parts at the seam matter: at each step the lowest of
        the left token's next merge, one across the seam and the right token's next merge is made,
        the leftmost first among equals.
        """
        a, b = self.edges(left)[1], self.edges(right)[0]
        if not self.in_order:
            return self.merge(self.bytes_of[left] + self.bytes_of[right]) == [left, right]
        rank, i, j, never = self.ranks.get, 0, 0, 1 << 40
        while True:
            across = rank(a[i] + b[j], never)
            next_left = rank(a[i + 1]) if i + 1 < len(a) else never
            next_right = rank(b[j + 1]) if j + 1 < len(b) else never
            if across < next_left and across <= next_right:
                return False
            if next_left == next_right == never:
                return True
            if next_left <= next_right:
                i += 1
            else:
                j += 1

    def extend(self, ends: list[int], piece: bytes) -> None:
        """Grow ``ends`` (last token of each prefix; entry 0 unused) to cover all of ``piece``."""
        get, known = self.ranks.get, self._apart
        if len(known) > 3_000_000:
            known.clear()
        for end in range(len(ends), len(piece) + 1):
            for start in range(max(0, end - self.longest), end):
                token = get(piece[start:end])
                if token is None:
                    continue
                if start:
                    fits = known.get(key := ends[start] << 32 | token)
                    if fits is None:
                        fits = known[key] = self.apart(ends[start], token)
                else:
                    fits = self.stays(token)
                if fits:
                    ends.append(token)
                    break

    def walk_back(self, ends: list[int]) -> list[int]:
        """Tokens of the whole piece, from the chain of last tokens."""
        out, at = [], len(ends) - 1
        while at > 0:
            out.append(ends[at])
            at -= len(self.bytes_of[ends[at]])
        return out[::-1]

    def encode(self, piece: bytes) -> list[int]:
        """Tokens of one piece.  A piece that is a token is that token, as in the library."""
        return next(self.encode_sorted([piece]))

    def encode_sorted(self, pieces: Iterable[bytes]):
        """Encode pieces in byte order; each starts from the prefix it shares with the one before."""
        ends, before = [0], b""
        for piece in pieces:
            if (whole := self.ranks.get(piece)) is not None:
                yield [whole]
                continue
            shared, most = 0, min(len(piece), len(before))
            while shared < most and piece[shared] == before[shared]:
                shared += 1
            del ends[shared + 1 :]
            self.extend(ends, piece)
            before = piece
            yield self.walk_back(ends)

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join([self.bytes_of[i] for i in ids])


class EditableText:
    """One piece whose encoding is kept up to date under appends and edits."""

    def __init__(self, encoder: PrefixEncoder, piece: bytes = b""):
        self.encoder, self.piece, self.ends = encoder, b"", [0]
        self.append(piece)

    def append(self, more: bytes) -> None:
        self.piece += more
        self.encoder.extend(self.ends, self.piece)

    def edit(self, at: int, removed: int, added: bytes) -> int:
        """Replace bytes; returns how many prefixes were worked out anew.

        Once as many prefixes in a row as the longest token has bytes end in the same token as
        before the edit, all later ones do as well, and the old entries are taken over.
        """
        old, shift = self.ends, len(added) - removed
        self.piece = self.piece[:at] + added + self.piece[at + removed :]
        self.ends = old[: at + 1]
        same = fresh = 0
        while len(self.ends) <= len(self.piece):
            end = len(self.ends)
            self.encoder.extend(self.ends, self.piece[:end])
            fresh += 1
            same = same + 1 if end > at + len(added) and old[end - shift] == self.ends[end] else 0
            if same >= self.encoder.longest:
                self.ends += old[end - shift + 1 :]
                break
        return fresh

    def tokens(self) -> list[int]:
        return self.encoder.walk_back(self.ends)


def _worker(path: str, pattern: str):
    """Encoder, splitter and piece caches of this Python worker, kept from task to task."""
    return worker_state(("prefix_bpe", path, pattern), lambda: (PrefixEncoder(load_ranks(path)), splitter(pattern), {}, {}))


def encode_texts(texts: list[str], path: str, pattern: str) -> tuple[list[str], list[bytes]]:
    """For each text its ids joined by commas, and the bytes that they decode to."""
    encoder, split, coded, decoded = _worker(path, pattern)
    cut = list(map(split, texts))
    if len(coded) > CACHE_PIECES:
        coded.clear()
        decoded.clear()
    by_bytes = sorted((p.encode(), p) for p in set(chain.from_iterable(cut)).difference(coded))
    for (_, piece), ids in zip(by_bytes, encoder.encode_sorted(b for b, _ in by_bytes)):
        coded[piece], decoded[piece] = ",".join(map(str, ids)), encoder.decode(ids)
    out = [",".join(map(coded.__getitem__, p)) for p in cut], [b"".join(map(decoded.__getitem__, p)) for p in cut]
    for raw, piece in by_bytes:
        if len(raw) > LONG_PIECE:
            del coded[piece], decoded[piece]
    return out


def encode_documents(docs: DataFrame, ranks_path: str, pattern: str, ids: bool = False) -> DataFrame:
    """Encode ``text`` of every row and decode the ids again.

    Returns doc_id, n_tokens, ids_sha256 (of the decimal ids joined by commas), decoded_sha256, and
    with ``ids`` the array token_ids too.  Null and empty texts have no token; rows are independent,
    so ties, repeated rows, null ids and further columns change nothing; an empty table gives none.
    One narrow stage: no shuffle, memory bounded by a batch of rows and the piece cache.
    """
    short_batches(docs.sparkSession)

    def run(batches):
        for batch in batches:
            texts = [x or "" for x in batch.column(1).to_pylist()]
            joined, back = encode_texts(texts, ranks_path, pattern)
            columns = [
                batch.column(0),
                pa.array([x.count(",") + 1 if x else 0 for x in joined], pa.int64()),
                pa.array([hashlib.sha256(x.encode()).hexdigest() for x in joined], pa.string()),
                pa.array([hashlib.sha256(x).hexdigest() for x in back], pa.string()),
            ]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if ids:
                columns.append(pa.array([[int(i) for i in x.split(",")] if x else [] for x in joined], pa.list_(pa.int32())))
                names.append("token_ids")
            yield pa.RecordBatch.from_arrays(columns, names=names)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", token_ids array<int>" * ids
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(run, schema)
