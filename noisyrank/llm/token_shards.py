"""Token ids in binary shards, each with a minimal perfect hash index from document keys to offsets.

Documents are range-partitioned by id before they are encoded, hence each task writes its shards in id order and the
shards of all tasks follow one another. A shard is one file in the folder that all executors share, written under
another name and renamed, so a task that runs twice leaves whole files only. What the job returns is a manifest with a
row per shard; offsets over the corpus are running sums of the manifest.

A shard file, all numbers little-endian:
    magic TOKSHRD1, then a JSON header of fixed length (counts and section sizes)
    levels    bit arrays of the hash index, 64-bit words, one array after the other
    prints    32-bit fingerprint of the key at each index
    slots     32-bit place (in id order) of the document at each index
    keys      64-bit document ids in order, and 32-bit numbers that tell repeated ids apart
    offsets   64-bit places of each document's first id, and the end
    payload   the ids, 16 or 32 bits each
"""

from __future__ import annotations

import json
import os
import re
import sys
import types
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from noisyrank.llm.text import documents
from noisyrank.plans.scratch import Stored, shared_path

MAGIC, HEADER = b"TOKSHRD1", 504
LEVELS, SPARSE = 40, 1.6
SHARD_IDS, PART_CHARS, CACHE, JOINED = 16_000_000, 4_000_000, 1_200_000, 1000
_CUT, _NO_CUT = re.compile(r" (?=\S)"), re.compile(r" (?!\S)")
_CORE = re.compile(r"[A-Za-zÀ-ÖØ-öø-ɏ]+(?=[^\w\s]|$)")


def mixed(keys: np.ndarray, seed: int) -> np.ndarray:
    """A 64-bit mix of keys, another for each seed."""
    with np.errstate(over="ignore"):
        x = keys.astype(np.uint64) + np.uint64((seed * 0x9E3779B97F4A7C15) & (2**64 - 1))
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


class PerfectHash:
    """Keys to 0..n-1, one to one. Level by level, keys that are alone at their place set its bit; the rest go on."""

    def __init__(self, sizes: list[int], words: np.ndarray):
        self.sizes, self.words = sizes, words
        ones = np.bitwise_count(words).astype(np.int64)
        self.before = np.cumsum(ones) - ones

    @classmethod
    def of(cls, keys: np.ndarray) -> PerfectHash:
        sizes, arrays, left = [], [], np.unique(keys)
        if len(left) != len(keys):
            raise ValueError("keys must be distinct")
        for level in range(LEVELS):
            if not len(left):
                break
            size = max(64, -(-int(len(left) * SPARSE) // 64) * 64)
            at = (mixed(left, level + 1) % np.uint64(size)).astype(np.int64)
            alone = np.bincount(at, minlength=size) == 1
            arrays.append(np.packbits(alone, bitorder="little").view("<u8"))
            sizes.append(size)
            left = left[~alone[at]]
        if len(left):
            raise RuntimeError("the hash index ran out of levels")
        return cls(sizes, np.concatenate(arrays) if arrays else np.zeros(0, "<u8"))

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Index of each key; -1 where no level has it. A key that was not indexed may get any index: check its fingerprint."""
        out = np.full(len(keys), -1, np.int64)
        left, base = np.arange(len(keys)), 0
        for level, size in enumerate(self.sizes):
            at = base + (mixed(keys[left], level + 1) % np.uint64(size)).astype(np.int64)
            word, bit = at >> 6, (at & 63).astype(np.uint64)
            there = (self.words[word] >> bit) & np.uint64(1) == 1
            w, b = word[there], bit[there]
            out[left[there]] = self.before[w] + np.bitwise_count(self.words[w] & ((np.uint64(1) << b) - np.uint64(1)))
            left, base = left[~there], base + size
        return out


def key_numbers(ids: np.ndarray, repeats: np.ndarray) -> np.ndarray:
    """Ids and the numbers of their repetitions as one 64-bit key."""
    return mixed(ids.view(np.uint64), 77) ^ mixed(repeats.astype(np.uint64), 78)


def shard_bytes(ids: np.ndarray, lengths: np.ndarray, payload: bytes, width: int) -> bytes:
    """One shard's file. ids must be in order."""
    n = len(ids)
    new = np.r_[True, ids[1:] != ids[:-1]] if n else np.zeros(0, bool)
    repeats = (np.arange(n) - np.flatnonzero(new)[np.cumsum(new) - 1]).astype("<u4") if n else np.zeros(0, "<u4")
    keys = key_numbers(ids, repeats)
    index = PerfectHash.of(keys)
    at = index.find(keys)
    prints, slots = np.zeros(n, "<u4"), np.zeros(n, "<u4")
    prints[at], slots[at] = (mixed(keys, 99) >> np.uint64(32)).astype("<u4"), np.arange(n)
    head = json.dumps({"n": n, "ids": int(lengths.sum()), "width": width, "levels": index.sizes}).encode()
    if len(head) > HEADER:
        raise RuntimeError("the header is too long")
    offsets = np.r_[0, np.cumsum(lengths)].astype("<i8")
    return b"".join([MAGIC, head.ljust(HEADER), index.words.tobytes(), prints.tobytes(), slots.tobytes(), ids.astype("<i8").tobytes(), repeats.tobytes(), offsets.tobytes(), payload])


class TokenShard:
    """Keyed access to a shard's ids in constant time."""

    def __init__(self, data: bytes):
        if data[:8] != MAGIC:
            raise ValueError("not a token shard")
        head = json.loads(data[8 : 8 + HEADER])
        self.n, self.end = head["n"], 8 + HEADER

        def take(kind: str, count: int) -> np.ndarray:
            out = np.frombuffer(data, kind, count, self.end)
            self.end += out.nbytes
            return out

        self.index = PerfectHash(head["levels"], take("<u8", sum(head["levels"]) // 64))
        self.prints, self.slots = take("<u4", self.n), take("<u4", self.n)
        self.keys, self.repeats = take("<i8", self.n), take("<u4", self.n)
        self.offsets, self.ids = take("<i8", self.n + 1), take(f"<u{head['width']}", head["ids"])

    def places(self, keys: np.ndarray, repeats: np.ndarray) -> np.ndarray:
        """Place of each key's document in this shard, -1 where the stored fingerprint says it isn't here."""
        numbers = key_numbers(keys, repeats)
        at = self.index.find(numbers)
        ok = at >= 0
        ok[ok] = self.prints[at[ok]] == (mixed(numbers[ok], 99) >> np.uint64(32)).astype(np.uint32)
        out = np.full(len(keys), -1, np.int64)
        out[ok] = self.slots[at[ok]]
        return out

    def get(self, key: int, repeat: int = 0) -> np.ndarray | None:
        at = int(self.places(np.array([key], dtype=np.int64), np.array([repeat]))[0])
        return None if at < 0 else self.ids[self.offsets[at] : self.offsets[at + 1]].astype(np.uint32)


def _file_system(path: str):
    """The Arrow file system of a URI and the path in it, for any store that executors share."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(re.sub("^s3a:", "s3:", path) if ":" in path else "file://" + path)


def _write(folder: str, name: str, data: bytes) -> str:
    store, where = _file_system(folder)
    store.create_dir(where, recursive=True)
    with store.open_output_stream(f"{where}/.{name}.part") as out:
        out.write(data)
    store.move(f"{where}/.{name}.part", f"{where}/{name}")
    return f"{folder}/{name}"


def read_shard(path: str) -> TokenShard:
    store, where = _file_system(path)
    with store.open_input_stream(where) as src:
        return TokenShard(src.read())


class Tokens:
    """A tokenizer of the tokenizers library, asked once for each new piece between spaces.

    A byte-level tokenizer splits before the last space of a run that a visible character follows, so what stands
    between such places is encoded apart. Tokenizers of another kind, and models without that split, get whole texts.
    """

    def __init__(self, path: str, end_id: int):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        spec = json.loads(self.library.to_str())
        pre = spec.get("pre_tokenizer") or {}
        self.apart = pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and not spec.get("normalizer")
        self.apart = self.apart and not any(" " in t["content"] or t["lstrip"] or t["rstrip"] or t["single_word"] for t in spec["added_tokens"])
        self.width = 2 if self.library.get_vocab_size() <= 1 << 16 else 4
        self.kind = f"<u{self.width}"
        self.end = np.array([end_id], self.kind).tobytes()
        self.known: dict[str, bytes] = {}
        self.marks: dict[str, bytes] = {}
        vocabulary = self.library.get_vocab()
        self.opens = np.zeros(max(vocabulary.values()) + 1, bool)
        self.opens[[i for t, i in vocabulary.items() if t[0] == "Ġ"]] = True

    def _encoded(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, self.kind).tobytes() for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _encoded_words(self, words: list[str]) -> list[bytes]:
        """Ids of words that are a space and letters: many are one text, in which just their first tokens begin with the space."""
        out: list[bytes] = []
        lots = [words[i : i + JOINED] for i in range(0, len(words), JOINED)]
        for lot, got in zip(lots, self.library.encode_batch_fast(["".join(lot) for lot in lots], add_special_tokens=False), strict=True):
            ids = np.array(got.ids, self.kind)
            starts = (np.flatnonzero(self.opens[ids]) * self.width).tolist()
            if len(starts) != len(lot):
                out += self._encoded(lot)
                continue
            packed = ids.tobytes()
            out += [packed[a:b] for a, b in zip(starts, [*starts[1:], len(packed)], strict=True)]
        return out

    def _learn(self, pieces: list[str]) -> None:
        """Add pieces, each of which stands after a space: a word before a mark is a token of its own to the library, hence is encoded apart from what follows."""
        known, marks, halves, cores, rests = self.known, self.marks, [], set(), set()
        for piece in pieces:
            m = _CORE.match(piece)
            if not m:
                rests.add(" " + piece)
                halves.append((None, " " + piece))
                continue
            core, rest = m[0], piece[m.end() :]
            if core not in known:
                cores.add(core)
            if rest and rest not in marks:
                rests.add(rest)
            halves.append((core, rest))
        new = list(cores)
        known.update(zip(new, self._encoded_words([" " + c for c in new]), strict=True))
        odd = list(rests)
        got = dict(zip(odd, self._encoded(odd), strict=True)) if odd else {}
        marks.update((r, b) for r, b in got.items() if r[0] != " ")
        for piece, (core, rest) in zip(pieces, halves, strict=True):
            if core is None:
                known[piece] = got[rest]
            elif rest:
                known[piece] = known[core] + marks[rest]

    def encode(self, texts: list[str]) -> list[bytes]:
        if not self.apart:
            return [b + self.end for b in self._encoded(texts)]
        known = self.known
        if len(known) > CACHE:
            known.clear()
            self.marks.clear()
        cut = [_CUT.split(t) if _NO_CUT.search(t) else t.split(" ") for t in texts]
        heads = self._encoded([pieces.pop(0) for pieces in cut])
        self._learn(list(set().union(*cut).difference(known)))
        return [b"".join([head, *map(known.__getitem__, pieces), self.end]) for head, pieces in zip(heads, cut, strict=True)]


def shared_tokens(path: str, end_id: int) -> Tokens:
    """The tokenizer of this worker process: tasks that follow one another here share what it knows."""
    kept = sys.modules.setdefault("_noisyrank_worker", types.ModuleType("_noisyrank_worker"))
    have = getattr(kept, "tokens", None)
    if have is None or have[0] != (path, end_id):
        have = kept.tokens = ((path, end_id), Tokens(path, end_id))
    return have[1]


_MANIFEST = "path string, first_id long, last_id long, n_docs long, n_tokens long"


def _writer(tokenizer_path: str, end_id: int, folder: str):
    def run(batches):
        tokens = shared_tokens(tokenizer_path, end_id)
        ids: list[np.ndarray] = []
        packed: list[bytes] = []
        count = 0

        def flush():
            nonlocal ids, packed, count
            keys = np.concatenate(ids)
            lengths = np.array([len(p) // tokens.width for p in packed], dtype=np.int64)
            path = _write(folder, f"{uuid.uuid4().hex}.tok", shard_bytes(keys, lengths, b"".join(packed), tokens.width))
            row = [[path], [int(keys[0])], [int(keys[-1])], [len(keys)], [int(lengths.sum())]]
            ids, packed, count = [], [], 0
            return pa.RecordBatch.from_arrays([pa.array(row[0]), *(pa.array(c, pa.int64()) for c in row[1:])], names=["path", "first_id", "last_id", "n_docs", "n_tokens"])

        for batch in batches:
            keys, texts, at = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1), 0
            while at < batch.num_rows:
                part, chars, first = [], 0, at
                while at < batch.num_rows and chars < PART_CHARS:
                    part.append(texts[at].as_py())
                    chars += len(part[-1])
                    at += 1
                got = tokens.encode(part)
                ids.append(keys[first:at])
                packed += got
                count += sum(map(len, got)) // tokens.width
                if count >= SHARD_IDS:
                    yield flush()
        if packed:
            yield flush()

    return run


def write_shards(docs: DataFrame, tokenizer_path: str, folder: str | None = None, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write all texts as token shards in folder (a new one in the shared folder by default); returns the manifest.

    Manifest: path, first_id, last_id, n_docs, n_tokens, start (ids in all shards before). A null text is empty; a
    document always has at least its end id. Rows with a null id have no key and are refused with an error. Rows that
    share an id are all written, in no stated order among them, and numbered. An empty table gives an empty manifest.
    """
    spark = docs.sparkSession
    folder = folder or shared_path(spark, "tokens")
    src = docs.select(F.coalesce(F.col(id_col).cast("long"), F.raise_error(F.lit("a document without an id")).cast("long")).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    ordered = src.repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id")
    manifest = Stored(ordered.mapInArrow(_writer(tokenizer_path, end_id, folder), _MANIFEST), "manifest").df
    order = W.orderBy("first_id", "last_id", "path").rowsBetween(W.unboundedPreceding, 0)
    return manifest.withColumn("start", F.sum("n_tokens").over(order) - F.col("n_tokens"))


def _reader(batches):
    for batch in batches:
        for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            shard = read_shard(path)
            at = shard.places(shard.keys, shard.repeats)
            if (at != np.arange(shard.n)).any():
                raise RuntimeError(f"{path}: the index misses a document")
            low, high = shard.offsets[at], shard.offsets[at + 1]
            crc = [zlib.crc32(shard.ids[a:b].astype("<u4").tobytes()) for a, b in zip(low.tolist(), high.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(shard.keys), pa.array(start + low), pa.array(high - low), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])


def read_shards(manifest: DataFrame) -> DataFrame:
    """One row per document, each found through its shard's index: doc_id, start, n_tokens, ids_crc32."""
    parts = max(int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1)
    return manifest.select("path", "start").repartition(parts, "path").mapInArrow(_reader, "doc_id long, start long, n_tokens long, ids_crc32 long")


def default_tokenizer() -> str:
    from noisyrank import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op3_token_shards(spark, sf_dir):
    return read_shards(write_shards(documents(spark, sf_dir), default_tokenizer()))
