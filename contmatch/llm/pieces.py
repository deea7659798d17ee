"""Exact SentencePiece encoding (merge type) by backtracking, and decoding.

A sequence of pieces is the result of merging exactly if each two neighbours are the result of merging their own
concatenation: merges go by rank and then from left to right, so the first merge across a border would also happen
among the two alone. An automaton over the reversed vocabulary gives, at each position, every piece that starts there,
longest first. The encoder takes the longest, steps to a shorter one where a pair would not stand, and steps back where
none is left; positions that failed are marked in a bit field and never entered again. Whether a pair stands is found
by merging it again, once for each pair.

Merges never cross a mark of white space that follows another character, nor a character that is no piece. Texts are
therefore cut there, and each cut's ids are found once in a task and kept in a table of bounded size.

Defined results: a null text counts as empty; an empty text has the begin and end ids only; each row is a document;
columns but doc_id and text are ignored; an empty table gives an empty result. Lone surrogates cannot be in a column.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from array import array
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contmatch.llm.common import arrow_map, documents, held, texts

MARK = "▁"
#: Cuts that a task keeps, and the longest cut worth keeping.
KEPT, KEPT_CHARS = 400_000, 64


def tokenizer_path(name: str) -> str:
    from contmatch import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def piece_model(path: str) -> PieceModel:
    """The model of a path, once in each Python worker: its tables of cuts and pairs serve task after task."""
    return held(("pieces", path), lambda: PieceModel(path))


class PieceModel:
    """A merge-type model file: pieces, ranks and byte pieces; encodes and decodes without the library's encoder."""

    def __init__(self, path: str) -> None:
        import ahocorasick
        from sentencepiece import sentencepiece_model_pb2 as proto

        model = proto.ModelProto()
        model.ParseFromString(Path(path).read_bytes())
        spec, norm = model.trainer_spec, model.normalizer_spec
        if spec.model_type != 2 or norm.precompiled_charsmap or norm.remove_extra_whitespaces or spec.treat_whitespace_as_suffix or not spec.byte_fallback:
            raise ValueError("only merge-type models with byte pieces and plain normalisation")
        if any(p.type == 4 for p in model.pieces):
            raise ValueError("user-defined pieces are not handled")
        self.prefix = norm.add_dummy_prefix
        self.strings = [p.piece for p in model.pieces]
        self.ids = {p.piece: i for i, p in enumerate(model.pieces) if p.type == 1}
        self.score = {p.piece: p.score for p in model.pieces if p.type == 1}
        self.bytes_ = {int(p.piece[1:-1], 16): i for i, p in enumerate(model.pieces) if p.type == 6}
        self.kind = [p.type for p in model.pieces]
        self.begin, self.end = (next(i for i, p in enumerate(model.pieces) if p.piece == s) for s in (spec.bos_piece, spec.eos_piece))
        self.size = [len(x) for x in self.strings]
        self.ends = ahocorasick.Automaton()
        for piece, i in self.ids.items():
            self.ends.add_word(piece[::-1], i)
        self.ends.make_automaton()
        self.single = frozenset(piece for piece in self.ids if len(piece) == 1)
        #: By piece, the longest shorter piece that begins it, or -1.
        self.shorter = [next((self.ids[x[:n]] for n in range(len(x) - 1, 0, -1) if x[:n] in self.ids), -1) for x in self.strings]
        self.stands: dict[int, bool] = {}
        inside = {c for piece in self.ids for c in piece}
        if any(MARK in piece.lstrip(MARK) for piece in self.ids):
            raise ValueError("a piece has a mark after another character")
        alone = "".join(chr(c) for c in range(128) if chr(c) not in inside)
        cut = re.escape(alone)
        self.cuts = re.compile(f"[{cut}]|{MARK}+[^{MARK}{cut}]*|[^{MARK}{cut}]+" if alone else f"{MARK}+[^{MARK}]*|[^{MARK}]+").findall
        self.kept: dict[str, bytes] = {}

    def merged(self, text: str) -> list[str]:
        """The pieces of a text by merging: the highest score first, from left to right among equals."""
        part, right, left = list(text), list(range(1, len(text) + 1)), list(range(-1, len(text) - 1))
        heap: list[tuple[float, int, str, str]] = []

        def offer(i: int) -> None:
            j = right[i]
            if j < len(part) and (s := self.score.get(part[i] + part[j])) is not None:
                heapq.heappush(heap, (-s, i, part[i], part[j]))

        for i in range(len(part)):
            offer(i)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = right[i]
            if part[i] != a or j >= len(part) or part[j] != b:
                continue
            part[i], part[j], right[i] = a + b, "", right[j]
            if right[j] < len(part):
                left[right[j]] = i
            if left[i] >= 0:
                offer(left[i])
            offer(i)
        return [p for p in part if p]

    def pair_stands(self, a: int, b: int) -> bool:
        """Whether merging the two pieces' concatenation gives the two again; kept in a table of bounded size."""
        if len(self.stands) > 4 * KEPT:
            self.stands.clear()
        x, y = self.strings[a], self.strings[b]
        known = self.stands[a << 32 | b] = self.merged(x + y) == [x, y]
        return known

    def backtrack(self, text: str) -> list[int]:
        """The ids of a text all of whose characters are pieces."""
        n, size, shorter, stands = len(text), self.size, self.shorter, self.stands
        longest, before = [-1] * n, -1
        for at, piece in self.ends.iter(text[::-1]):  # of those that end at a place the longest comes first
            if at != before:
                longest[n - 1 - at] = piece
                before = at
        alive = bytearray(b"\x01") * (n + 1)  # a bit for each position; 0 where nothing leads on
        path: list[int] = []
        at, last, piece = 0, -1, longest[0]
        while True:
            to = at + size[piece]
            if alive[to] and (last < 0 or (known if (known := stands.get(last << 32 | piece)) is not None else self.pair_stands(last, piece))):
                path.append(piece)
                if to == n:
                    return path
                at, last, piece = to, piece, longest[to]
                continue
            piece = shorter[piece]
            while piece < 0:  # nothing leads on from here: back to the piece that led here
                alive[at] = 0
                piece = path.pop()
                at -= size[piece]
                last = path[-1] if path else -1
                piece = shorter[piece]

    def encode_cut(self, cut: str) -> bytes:
        """The ids of a cut as little-endian unsigned 32-bit integers."""
        if self.single.issuperset(cut):
            return array("I", self.backtrack(cut)).tobytes()
        ids: list[int] = []
        at = 0
        while at < len(cut):
            to = at
            while to < len(cut) and cut[to] in self.single:
                to += 1
            if to > at:
                ids.extend(self.backtrack(cut[at:to]))
            else:
                ids.extend(self.bytes_[b] for b in cut[at].encode())
                to += 1
            at = to
        return array("I", ids).tobytes()

    def encode(self, text: str) -> bytes:
        """All ids of a text with the begin and end ids, as little-endian unsigned 32-bit integers."""
        if text:
            text = (MARK if self.prefix else "") + text.replace(" ", MARK)
        kept, out = self.kept, []
        for cut in self.cuts(text):
            ids = kept.get(cut)
            if ids is None:
                ids = self.encode_cut(cut)
                if len(cut) <= KEPT_CHARS:
                    if len(kept) >= KEPT:
                        kept.clear()
                    kept[cut] = ids
            out.append(ids)
        return b"".join([self.begin.to_bytes(4, "little"), *out, self.end.to_bytes(4, "little")])

    def decode(self, ids: np.ndarray) -> str:
        """The text of ids: pieces joined, marks as spaces, the leading one away, byte pieces as UTF-8."""
        table = self.__dict__.get("table")
        if table is None:
            table = self.table = [b"" if k == 3 else bytes([int(s[1:-1], 16)]) if k == 6 else " ⁇ ".encode() if k == 2 else s.replace(MARK, " ").encode() for s, k in zip(self.strings, self.kind, strict=True)]
        out = b"".join(map(table.__getitem__, ids.tolist()))
        if self.prefix:
            first = next((i for i in ids[:8].tolist() if self.kind[i] != 3), None)
            if first is not None and self.kind[first] == 1 and out.startswith(b" "):
                out = out[1:]
        return out.decode("utf-8", "replace")


def encoded(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids (little-endian unsigned 32-bit), ids_sha256 and decoded_sha256 for each row."""

    def make():
        model = piece_model(path)

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            n, ids_, sha, back = [], [], [], []
            for text in texts(batch):
                ids = model.encode(text.decode())
                ids_.append(ids)
                n.append(len(ids) // 4)
                sha.append(hashlib.sha256(ids).hexdigest())
                back.append(hashlib.sha256(model.decode(np.frombuffer(ids, "<u4")).encode()).hexdigest())
            return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(ids_, pa.binary()), pa.array(sha), pa.array(back)], ["doc_id", "n_tokens", "ids", "ids_sha256", "decoded_sha256"])

        return one

    return arrow_map(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), make, "doc_id long, n_tokens long, ids binary, ids_sha256 string, decoded_sha256 string")


def op3_piece_backtracking(spark, sf_dir: str) -> DataFrame:
    return encoded(documents(spark, sf_dir), tokenizer_path("piece_bpe_32k.model")).drop("ids")
