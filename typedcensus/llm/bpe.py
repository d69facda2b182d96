"""Byte-level BPE: a priority queue of merge ranks over a doubly linked list of symbols.

The vocabulary file is a parameter. Texts are cut as the file's byte-level
pre-tokeniser cuts them, and special tokens in a text are single ids. Decoding
concatenates vocabulary strings and reads the bytes as UTF-8, bad ones replaced.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator
from heapq import heapify, heappop, heappush

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import text_table

#: The pre-tokeniser's pattern of byte-level BPE vocabularies.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Pieces whose ids a worker keeps in a generation, and bytes of the longest one it keeps.
KEPT_PIECES, LONGEST_KEPT = 400_000, 64


def byte_letters() -> list[str]:
    """The printable letter for each byte in byte-level vocabularies: itself where printable, else from 256 on."""
    printable = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(256, 512))
    return [chr(b if b in printable else next(spare)) for b in range(256)]


class BytePairCoder:
    """Encodes and decodes with one vocabulary file of the tokenizers library."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        model = spec["model"]
        self.letters = byte_letters()
        byte_of = {c: b for b, c in enumerate(self.letters)}
        vocab = dict(model["vocab"])
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        #: A pair of ids (the first times 2**32, plus the second) to its rank; a rank to the id that the pair becomes.
        self.rank_of = {vocab[a] << 32 | vocab[b]: rank for rank, (a, b) in reversed([*enumerate(merges)])}
        self.made_of = [vocab[a + b] for a, b in merges]
        self.start = [vocab[c] for c in self.letters]
        self.first_rank = [self.rank_of.get(self.start[a] << 32 | self.start[b], -1) for a in range(256) for b in range(256)]
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.strings = {i: bytes(byte_of[c] for c in s) if all(c in byte_of for c in s) else s.encode() for s, i in (vocab | self.special).items()}
        self.cut = regex.compile(PATTERN)
        self.cut_special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.kept: dict[str, tuple[str, tuple[int, ...]]] = {}
        self.older: dict[str, tuple[str, tuple[int, ...]]] = {}

    def __reduce__(self):
        raise TypeError("a coder is built where it is used")

    def merge(self, piece: bytes) -> list[int]:
        """Ids of one piece. The queue holds rank and place in one integer; ranks has the present rank of each place's pair, so an entry that differs is stale."""
        n = len(piece)
        ids = [self.start[b] for b in piece]
        first_rank, rank_of, made_of = self.first_rank, self.rank_of.get, self.made_of
        ranks = [first_rank[a << 8 | b] for a, b in zip(piece, piece[1:])]
        ranks.append(-1)
        queue = [rank << 32 | i for i, rank in enumerate(ranks) if rank >= 0]
        if not queue:
            return ids
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heapify(queue)
        while queue:
            i = heappop(queue)
            rank = i >> 32
            i &= 0xFFFFFFFF
            if ranks[i] != rank:
                continue
            j = after[i]
            ids[i] = made = made_of[rank]
            ids[j] = ranks[j] = -1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                ranks[i] = rank = rank_of(made << 32 | ids[k], -1)
                if rank >= 0:
                    heappush(queue, rank << 32 | i)
            else:
                ranks[i] = -1
            if i:
                h = before[i]
                ranks[h] = rank = rank_of(ids[h] << 32 | made, -1)
                if rank >= 0:
                    heappush(queue, rank << 32 | h)
        return [x for x in ids if x >= 0]

    def piece(self, text: str) -> tuple[str, tuple[int, ...]]:
        """A piece seen before, or merged anew. Two generations are kept, so that frequent pieces stay."""
        found = self.older.get(text)
        if found is None:
            piece = text.encode()
            ids = tuple(self.merge(piece))
            found = (",".join(map(str, ids)), ids)
            if len(piece) > LONGEST_KEPT:
                return found
        if len(self.kept) >= KEPT_PIECES:
            self.older, self.kept = self.kept, {}
        self.kept[text] = found
        return found

    def coded(self, text: str) -> tuple[list[int], list[str]]:
        """The ids of a text, and the decimal ids of each of its pieces."""
        ids: list[int] = []
        labels: list[str] = []
        for at, part in enumerate(self.cut_special.split(text) if self.cut_special else [text]):
            if at % 2:
                ids.append(self.special[part])
                labels.append(str(self.special[part]))
                continue
            for word in self.cut.findall(part):
                label, found = self.kept.get(word) or self.piece(word)
                labels.append(label)
                ids += found
        return ids, labels

    def encode(self, text: str) -> list[int]:
        return self.coded(text)[0]

    def decode(self, ids: list[int]) -> str:
        strings = self.strings
        return b"".join([strings[i] for i in ids]).decode("utf-8", "replace")


def encode_documents(docs: DataFrame, vocabulary: str, keep_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and, if asked for, the ids themselves.

    One narrow pass in Arrow batches: no shuffle, and a worker holds one batch
    and a bounded table of pieces. A null text is empty and has no tokens; a
    null doc_id stays null; repeated rows are encoded each for itself; an empty
    table gives no rows; other columns are not read.
    """
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>" if keep_ids else "")

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = None
        for batch in batches:
            coder = coder or BytePairCoder(vocabulary)
            counts, digests, decoded, all_ids = [], [], [], []
            for text in batch.column(1):
                ids, written = coder.coded(text.as_py() or "")
                counts.append(len(ids))
                digests.append(hashlib.sha256(",".join(written).encode()).hexdigest())
                decoded.append(hashlib.sha256(coder.decode(ids).encode()).hexdigest())
                if keep_ids:
                    all_ids.append(ids)
            columns = {"doc_id": batch.column(0), "n_tokens": pa.array(counts, pa.int64()), "ids_sha256": pa.array(digests, pa.string()), "decoded_sha256": pa.array(decoded, pa.string())}
            if keep_ids:
                columns["ids"] = pa.array(all_ids, pa.list_(pa.int32()))
            yield pa.RecordBatch.from_pydict(columns)

    return text_table(docs).mapInArrow(encode, schema)
