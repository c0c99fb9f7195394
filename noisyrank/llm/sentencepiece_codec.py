"""SentencePiece merge vocabularies, encoded here and checked against the library batch by batch.

No piece joins a space mark to what stands before it, so a text falls into segments that are encoded apart and looked
up when they come again. A new segment is a row of symbols and an agenda of adjacent pairs in order of score: the best
pair is merged, the leftmost of equals, until no pair is a piece. Short segments of a batch are merged side by side, a
pair each per step; a long one has a heap of its own. The library encodes the same segments; where it differs its ids
are taken and counted in ``differing``.
"""

from __future__ import annotations

import hashlib
import heapq
import re
import struct
import sys
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.llm.text import documents

MARK = "▁"
LONG, CACHE, PART_CHARS, OTHER = 48, 600_000, 2_000_000, 1 << 24
_SEGMENT = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")


class MergeVocabulary:
    """A merge-type model's pieces as numbered symbols, with the pairs of symbols that are pieces again."""

    def __init__(self, model_path: str):
        import sentencepiece

        self.library = sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
        normal = [i for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        texts = {sp.id_to_piece(i): i for i in normal}
        if any(re.search(f"[^{MARK}]{MARK}", p) for p in texts):
            raise ValueError("a piece joins a space mark to what stands before it; segments can't be encoded apart")
        self.bos, self.eos, self.unk = sp.bos_id(), sp.eos_id(), sp.unk_id()
        self.bytes = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.byte_fallback = all(sp.is_byte(i) for i in self.bytes)
        # A symbol is a piece's id, or OTHER + code point for a character that is no piece.
        self.piece = texts
        self.of_char = np.arange(sys.maxunicode + 1, dtype=np.int64) + OTHER
        for piece, i in texts.items():
            if len(piece) == 1:
                self.of_char[ord(piece)] = i
        self.merge: dict[tuple[int, int], int] = {}
        for piece, i in texts.items():
            for cut in range(1, len(piece)):
                a, b = self._symbol(piece[:cut]), self._symbol(piece[cut:])
                if a is not None and b is not None:
                    self.merge[a, b] = i
        self.score = {i: sp.get_score(i) for i in normal}
        rank = {s: r for r, s in enumerate(sorted(set(self.score.values()), reverse=True))}
        pairs = sorted((a << 32 | b, i) for (a, b), i in self.merge.items())
        self.pair_keys = np.array([k for k, _ in pairs], dtype=np.int64)
        self.pair_piece = np.array([i for _, i in pairs], dtype=np.int64)
        self.pair_rank = np.array([rank[self.score[i]] for _, i in pairs], dtype=np.int64)

    def _symbol(self, part: str) -> int | None:
        return int(self.of_char[ord(part)]) if len(part) == 1 else self.piece.get(part)

    def finish(self, symbols: list[int]) -> list[int]:
        """Ids of merged symbols: pieces as they are, other characters as bytes or the unknown id."""
        out: list[int] = []
        for s in symbols:
            if s < OTHER:
                out.append(s)
            elif self.byte_fallback:
                out.extend(self.bytes[b] for b in chr(s - OTHER).encode())
            elif not out or out[-1] != self.unk:
                out.append(self.unk)
        return out

    def merged(self, segment: str) -> list[int]:
        """Symbols of one segment by a heap of (score, place) over its linked symbols."""
        symbols = self.of_char[np.frombuffer(segment.encode("utf-32-le"), "<u4")].tolist()
        n = len(symbols)
        left, right = list(range(-1, n - 1)), [*range(1, n), -1]
        agenda: list[tuple[float, int, int, int]] = []

        def propose(i: int, j: int) -> None:
            if i >= 0 and j >= 0 and (piece := self.merge.get((symbols[i], symbols[j]))) is not None:
                heapq.heappush(agenda, (-self.score[piece], i, symbols[i], symbols[j]))

        for i in range(n - 1):
            propose(i, i + 1)
        while agenda:
            _, i, a, b = heapq.heappop(agenda)
            j = right[i]
            if symbols[i] != a or j < 0 or symbols[j] != b:
                continue  # one of the two has been merged meanwhile
            symbols[i], symbols[j] = self.merge[a, b], -1
            right[i] = right[j]
            if right[j] >= 0:
                left[right[j]] = i
            propose(left[i], i)
            propose(i, right[i])
        return [s for s in symbols if s >= 0]

    def _look_up(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(self.pair_keys, keys), len(self.pair_keys) - 1)
        return at, self.pair_keys[at] == keys

    def merged_together(self, segments: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Symbols of many segments, merged side by side, end to end; and where each segment's begin (with the last end)."""
        owner = np.repeat(np.arange(len(segments)), [len(s) for s in segments])
        flat = self.of_char[np.frombuffer("".join(segments).encode("utf-32-le"), "<u4")]
        symbols, owners = [], []
        worst = np.int64(1) << 40
        at = np.zeros(len(flat), np.int64)
        order = np.full(len(flat), worst)
        if len(flat) > 1:
            found, fits = self._look_up((flat[:-1] << 32) | flat[1:])
            fits &= owner[:-1] == owner[1:]
            at[:-1], order[:-1] = found, np.where(fits, self.pair_rank[found], worst)
        while len(flat):
            starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            counts = np.diff(np.r_[starts, len(flat)])
            best = np.minimum.reduceat(order, starts)
            done = np.repeat(best == worst, counts)
            if done.any():
                symbols.append(flat[done])
                owners.append(owner[done])
            hit = np.flatnonzero((order == np.repeat(best, counts)) & ~done)
            if not len(hit):
                break
            hit = hit[np.r_[True, owner[hit[1:]] != owner[hit[:-1]]]]  # the leftmost of equals
            flat[hit] = self.pair_piece[at[hit]]
            keep = ~done
            keep[hit + 1] = False
            place = np.cumsum(keep) - 1
            flat, owner, at, order = flat[keep], owner[keep], at[keep], order[keep]
            # Only pairs at a merged symbol are new.
            i = place[hit]
            i = np.concatenate([i, i[i > 0] - 1])
            order[i] = worst
            i = i[i + 1 < len(flat)]
            i = i[owner[i] == owner[i + 1]]
            found, fits = self._look_up((flat[i] << 32) | flat[i + 1])
            at[i[fits]], order[i[fits]] = found[fits], self.pair_rank[found[fits]]
        owners_all = np.concatenate(owners) if owners else np.zeros(0, np.int64)
        by = np.argsort(owners_all, kind="stable")
        return (np.concatenate(symbols)[by] if owners else flat), np.r_[0, np.cumsum(np.bincount(owners_all, minlength=len(segments)))]

    def encode_segments(self, segments: list[str]) -> tuple[list[bytes], int]:
        """Packed ids of segments that start with a mark, and how many of them the library encodes otherwise."""
        short = [k for k, s in enumerate(segments) if len(s) <= LONG]
        flat, bounds = self.merged_together([segments[k] for k in short])
        packed, ends = flat.astype("<u4").tobytes(), (bounds * 4).tolist()
        odd = set(np.searchsorted(bounds, np.flatnonzero(flat >= OTHER), "right").tolist())
        out = [b""] * len(segments)
        for n, k in enumerate(short):
            out[k] = packed[ends[n] : ends[n + 1]]
        for n in odd:
            out[short[n - 1]] = _pack(self.finish(flat[bounds[n - 1] : bounds[n]].tolist()))
        for k, s in enumerate(segments):
            if len(s) > LONG:
                out[k] = _pack(self.finish(self.merged(s)))
        plain = [s[1:].replace(MARK, " ") for s in segments]
        theirs = self.library.encode(plain, num_threads=1)
        all_theirs = np.fromiter(chain.from_iterable(theirs), "<u4").tobytes()
        differing, end = 0, 0
        for k, ids in enumerate(theirs):
            start, end = end, end + 4 * len(ids)
            if all_theirs[start:end] != out[k] and plain[k]:
                out[k] = all_theirs[start:end]
                differing += 1
        return out, differing


def _pack(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


class Encoder:
    """Ids of texts as little-endian 32-bit numbers, segment by segment, with a bounded store of segments seen."""

    def __init__(self, vocabulary: MergeVocabulary):
        self.vocabulary = vocabulary
        self.known: dict[str, bytes] = {}
        self.differing = 0

    def encode(self, texts: list[str]) -> list[bytes]:
        v, known = self.vocabulary, self.known
        cut = [_SEGMENT.findall(MARK + t.replace(" ", MARK)) if t else [] for t in texts]
        if len(known) > CACHE:
            known.clear()
        new = list(set().union(*cut).difference(known))
        packed, differing = v.encode_segments(new)
        self.differing += differing
        known.update(zip(new, packed, strict=True))
        head, tail = _pack([v.bos]), _pack([v.eos])
        return [b"".join([head, *map(known.__getitem__, segments), tail]) for segments in cut]


def _codec(model_path: str, with_text: bool):
    def run(batches):
        encoder = Encoder(MergeVocabulary(model_path))
        decode = encoder.vocabulary.library.decode
        for batch in batches:
            texts, at = batch.column(1), 0
            while at < batch.num_rows:
                part, chars, first = [], 0, at
                while at < batch.num_rows and chars < PART_CHARS:
                    part.append(texts[at].as_py() or "")
                    chars += len(part[-1])
                    at += 1
                before = encoder.differing
                packed = encoder.encode(part)
                decoded = [decode(np.frombuffer(p, "<u4").tolist()) for p in packed]
                sha = lambda b: hashlib.sha256(b).hexdigest()
                columns = [
                    batch.column(0).slice(first, at - first), pa.array([len(p) // 4 for p in packed], pa.int64()), pa.array(list(map(sha, packed))),
                    pa.array([sha(d.encode()) for d in decoded]), pa.array([encoder.differing - before] + [0] * (len(part) - 1), pa.int64()),
                ]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "differing"]
                if with_text:
                    columns += [pa.array([np.frombuffer(p, "<u4").astype(np.int32) for p in packed], pa.list_(pa.int32())), pa.array(decoded)]
                    names += ["ids", "decoded"]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return run


def encode_and_decode(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """One row per row of docs: doc_id, n_tokens, ids_sha256, decoded_sha256, differing; with_text adds ids and decoded.

    Ids include the begin and end ids. A null text is empty. differing counts, on the first row of each part of a
    batch, new segments for which the library's ids replaced those found here; it is 0 unless one of them errs. Rows
    that repeat, ids that are null and empty tables need no care: rows are independent.
    """
    kind = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, differing long" + (", ids array<int>, decoded string" if with_text else "")
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_codec(model_path, with_text), kind)


def default_model() -> str:
    from noisyrank import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op7_sentencepiece(spark, sf_dir):
    return encode_and_decode(documents(spark, sf_dir), default_model()).drop("differing")
