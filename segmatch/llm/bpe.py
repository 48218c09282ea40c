"""Byte-level BPE by backtracking over longest matches.

The tokens' bytes, read as Latin-1, form an automaton that finds the longest token at each place of a piece. The encoder
takes the longest, falls back to the next shorter prefix token, and steps back where neither fits. Two adjacent tokens
fit if merging by ranks would never join across their border; that test is memoised. The result equals merging by ranks,
in time linear in the piece.
"""

from __future__ import annotations

import base64
import hashlib
from struct import pack

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from segmatch.llm.common import PieceCache, map_arrow, texts_of


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class BacktrackingBpe:
    """Encoder and decoder for a rank table in which longer tokens are merges of two tokens of lower rank."""

    def __init__(self, ranks: dict[bytes, int], most_pairs: int = 1_000_000):
        import ahocorasick

        self.ranks, self.most_pairs = ranks, most_pairs
        self.vocab: list[bytes] = [b""] * (max(ranks.values()) + 1)
        for token, rank in ranks.items():
            self.vocab[rank] = token
        self.size = [len(x) for x in self.vocab]
        self.fit: dict[tuple[int, int], bool] = {}
        self.auto = ahocorasick.Automaton()
        for token, rank in ranks.items():
            self.auto.add_word(token.decode("latin-1"), (len(token), rank))
        self.auto.make_automaton()
        self.split: dict[int, tuple[int, int]] = {}
        self.joined: dict[tuple[int, int], int] = {}
        self.shorter: list[int] = [-1] * len(self.vocab)
        for token, rank in ranks.items():
            for n in range(len(token) - 1, 0, -1):
                if (r := ranks.get(token[:n])) is not None:
                    self.shorter[rank] = r
                    break
            if len(token) > 1:
                halves = self._halves(token, rank)
                if halves:
                    self.split[rank] = halves
                    self.joined[halves] = rank

    def _halves(self, token: bytes, rank: int) -> tuple[int, int] | None:
        """The two tokens whose merge makes this one, found by merging its bytes with lower ranks only."""
        parts = [token[i : i + 1] for i in range(len(token))]
        while len(parts) > 2:
            at, low = -1, rank
            for i in range(len(parts) - 1):
                r = self.ranks.get(parts[i] + parts[i + 1])
                if r is not None and r < low:
                    at, low = i, r
            if at < 0:
                return None
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return self.ranks[parts[0]], self.ranks[parts[1]]

    def fits(self, left: int, right: int) -> bool:
        """Whether merging by ranks leaves ``left`` and ``right`` side by side; memoised."""
        found = self.fit.get((left, right))
        if found is None:
            if len(self.fit) >= self.most_pairs:
                self.fit.clear()
            found = self.fit[left, right] = self._fits(left, right)
        return found

    def _fits(self, left: int, right: int) -> bool:
        # Undo merges on either side of the border, the latest first; a merge across it that comes before those undone breaks the pair.
        split, joined = self.split, self.joined
        bar = len(self.vocab) + 1
        while True:
            across = joined.get((left, right))
            if across is not None and across < bar:
                return False
            l_ok, r_ok = left in split, right in split
            if not l_ok and not r_ok:
                return True
            # The right side's merge of equal rank comes after the left's, as merges run from left to right.
            if l_ok and (not r_ok or left > right):
                bar, left = left, split[left][1]
            else:
                bar, right = right + 1, split[right][0]

    def encode_piece(self, piece: bytes) -> list[int]:
        whole = self.ranks.get(piece)
        if whole is not None or not piece:
            return [] if whole is None else [whole]
        n = len(piece)
        # Matches come by their end, at one end the longest first; so for each start, the last to come is the longest.
        longest = {end - length: rank for end, (length, rank) in self.auto.iter(piece.decode("latin-1"))}
        size, shorter, fit = self.size, self.shorter, self.fit
        dead: set[int] = set()
        out: list[int] = []
        at, token, last = 0, longest[-1], -1
        while True:
            end = at + size[token]
            if end not in dead:
                if last < 0:
                    fine = True
                elif (fine := fit.get((last, token))) is None:
                    fine = self.fits(last, token)
                if fine:
                    out.append(token)
                    if end == n:
                        return out
                    at, last, token = end, token, longest[end - 1]
                    continue
            token = shorter[token]
            while token < 0:
                # Nothing starts here: this place is dead, and the token before gives way to a shorter one.
                dead.add(at)
                gone = out.pop()
                at -= size[gone]
                token = shorter[gone]
                last = out[-1] if out else -1

    def decode(self, ids: np.ndarray) -> bytes:
        return b"".join(map(self.vocab.__getitem__, ids.tolist()))


class TextEncoder:
    """Whole texts by the tokenizer's splitting pattern; every match is encoded on its own."""

    def __init__(self, path: str, pattern: str):
        import regex

        from segmatch import _tokenizer_assets

        self.bpe = BacktrackingBpe(load_ranks(path))
        self.find = regex.compile(pattern).findall
        # Cutting texts at spaces agrees with this pattern; under another one, whole texts are matched.
        self.cache = PieceCache(self._pieces, glue=True) if pattern == _tokenizer_assets.PATTERN else None

    def _pieces(self, texts: list[str]) -> list[bytes]:
        one, find = self.bpe.encode_piece, self.find
        out = []
        for t in texts:
            # A space and ASCII letters are one match of the pattern.
            parts = [t] if t[1:].isascii() and t[1:].isalpha() and t[0] == " " else find(t) if t else ()
            ids = one(parts[0].encode()) if len(parts) == 1 else [i for m in parts for i in one(m.encode())]
            out.append(pack(f"<{len(ids)}I", *ids))
        return out

    def packed(self, texts: list[str]) -> list[bytes]:
        if self.cache is not None:
            return self.cache.packed(texts)
        ids = ([i for m in self.find(t) for i in self.bpe.encode_piece(m.encode())] for t in texts)
        return [pack(f"<{len(x)}I", *x) for x in ids]


_ENCODERS: dict[tuple[str, str], TextEncoder] = {}


def encoder(path: str, pattern: str) -> TextEncoder:
    """One encoder for each Python worker, kept between tasks."""
    if (path, pattern) not in _ENCODERS:
        _ENCODERS[path, pattern] = TextEncoder(path, pattern)
    return _ENCODERS[path, pattern]


def encode(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids array<int>) of each row. A null text counts as empty and gives no ids; repeated rows stay; no order is kept."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        ids = [np.frombuffer(p, "<u4").astype(np.int32) for p in encoder(path, pattern).packed(texts_of(b.column(1)))]
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["id", "ids"])

    kind = dict(docs.dtypes)[id_col]
    return map_arrow(docs.select(docs[id_col].alias("id"), docs[text_col].alias("text")), run, f"id {kind}, ids array<int>").withColumnRenamed("id", id_col)


def decode(encoded: DataFrame, path: str, pattern: str, id_col: str = "doc_id") -> DataFrame:
    """(id, bytes binary) of rows (id, ids); null ids count as none. Raises on an id outside the vocabulary."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        bpe = encoder(path, pattern).bpe
        out = [bpe.decode(np.asarray(x or [], dtype=np.int64)) for x in b.column(1).to_pylist()]
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.binary())], names=["id", "bytes"])

    kind = dict(encoded.dtypes)[id_col]
    return map_arrow(encoded.select(encoded[id_col].alias("id"), "ids"), run, f"id {kind}, bytes binary").withColumnRenamed("id", id_col)


def round_trip(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, SHA-256 of the packed ids and of the bytes decoded from them; null text counts as empty.

    One pass without a shuffle: each row depends on itself alone, so a lost task is simply run again.
    """

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        enc = encoder(path, pattern)
        n, ids_sha, back_sha = [], [], []
        for packed in enc.packed(texts_of(b.column(1))):
            n.append(len(packed) // 4)
            ids_sha.append(hashlib.sha256(packed).hexdigest())
            back_sha.append(hashlib.sha256(enc.bpe.decode(np.frombuffer(packed, "<u4"))).hexdigest())
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(back_sha)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return map_arrow(docs.select(docs["doc_id"].cast("long"), docs["text"]), run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
