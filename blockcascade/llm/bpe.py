"""Byte-level BPE encoding and decoding in batched numpy merge rounds.

The distinct pre-tokens of a run of texts lie end to end in one flat array of symbols. In every round the
lowest-rank pair of each pre-token is merged at all its places, for all pre-tokens at once; ranks of changed pairs
are found by their place in a hash table of the pair keys. Pre-tokens without a mergeable pair leave the array.

The vocabulary file is read on the driver (its path is a parameter) and sent to the executors as arrays; its size is
that of the vocabulary, whatever the data.

Edge cases: a null text counts as empty and gives no ids; the strings of added tokens in a text become their ids, as
in the library; equal rows repeated give equal results; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from .common import Places, ragged, table

# Fixed value: the public pattern that splits text before byte-level merges.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
NEWER = PATTERN.replace(r"\p{L}", r"[\p{L}--{new}]").replace(r"\p{N}", r"[\p{N}--{new}]").replace(r"[^\s[\p{L}--{new}][\p{N}--{new}]]", r"(?:[^\s\p{L}\p{N}]|{new})")
NONE = np.int32(1 << 30)
RUN_CHARS = 2_000_000


def default_file() -> str:
    from blockcascade import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


def newer_letters() -> str:
    """A character class of the letters and digits that the pattern library knows and the tokenizer library doesn't.

    The two follow different versions of Unicode; characters that the standard library knows are in both.
    """
    from tokenizers import Regex, pre_tokenizers

    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    new = [ord(c) for run in regex.findall(r"[\p{L}\p{N}]+", every) for c in run if unicodedata.category(c) == "Cn"]
    cut = pre_tokenizers.Split(Regex(r"[\p{L}\p{N}]"), "removed").pre_tokenize_str("".join(map(chr, new)))
    new = [ord(c) for piece, _ in cut for c in piece]  # what is left is no letter there
    runs: list[list[int]] = []
    for c in new:
        if runs and c == runs[-1][1] + 1:
            runs[-1][1] = c
        else:
            runs.append([c, c])
    return "[" + "".join(f"{chr(a)}-{chr(b)}" for a, b in runs) + "]" if runs else ""


class Bpe:
    """Merge table, byte symbols and token bytes of a vocabulary, as arrays."""

    def __init__(self, file: str):
        spec = json.loads(Path(file).read_text(encoding="utf-8"))
        vocab = spec["model"]["vocab"]
        pairs = [tuple(m.split(" ") if isinstance(m, str) else m) for m in spec["model"]["merges"]]
        letters = byte_letters()
        self.byte_id = np.array([vocab[c] for c in letters], np.int32)
        keys = np.array([(vocab[a] << 20) | vocab[b] for a, b in pairs], np.int64)
        self.merged = np.array([vocab[a + b] for a, b in pairs], np.int32)
        self.places = Places(keys)  # a pair's rank is its place among the merges
        self.added = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.split_added = regex.compile("(" + "|".join(regex.escape(c) for c in sorted(self.added, key=len, reverse=True)) + ")") if self.added else None
        self.new = newer_letters()
        back = {c: b for b, c in enumerate(letters)}
        raw: dict[int, bytes] = {i: bytes(back[c] for c in t) for t, i in vocab.items()} | {i: c.encode() for c, i in self.added.items()}
        size = max(raw) + 1
        self.piece_bounds = np.concatenate([[0], np.cumsum([len(raw.get(i, b"")) for i in range(size)])]).astype(np.int64)
        self.pieces = np.frombuffer(b"".join(raw.get(i, b"") for i in range(size)), np.uint8)
        self.size = size

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Merge ranks of pairs of symbols, NONE where they don't merge."""
        out = self.places((left.astype(np.int64) << 20) | right)
        out[out < 0] = NONE
        return out

    def merge(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words, flat, and each word's first one (n + 1 entries)."""
        size = np.fromiter(map(len, words), np.int64, len(words))
        sym = self.byte_id[np.frombuffer(b"".join(words), np.uint8)]
        owner = np.repeat(np.arange(len(words), dtype=np.int32), size)
        done_sym, done_owner = [], []
        rank = np.full(len(sym), NONE, np.int32)
        if len(sym) > 1:
            inner = np.flatnonzero(owner[1:] == owner[:-1])
            rank[inner] = self.rank(sym[inner], sym[inner + 1])
        while len(sym):
            head = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
            count = np.diff(np.append(head, len(sym)))
            least = np.minimum.reduceat(rank, head)
            if (over := least == NONE).any():
                gone = np.repeat(over, count)
                done_sym.append(sym[gone])
                done_owner.append(owner[gone])
                stay = ~gone
                sym, owner, rank, least, count = sym[stay], owner[stay], rank[stay], least[~over], count[~over]
                if not len(sym):
                    break
            at = np.flatnonzero(rank == np.repeat(least, count))
            if len(at) > 1:  # a symbol that pairs with itself: every other place of a row of them
                new = np.concatenate([[True], np.diff(at) > 1])
                first = at[np.maximum.accumulate(np.where(new, np.arange(len(at)), 0))]
                at = at[(at - first) % 2 == 0]
            sym[at] = self.merged[rank[at]]
            keep = np.ones(len(sym), bool)
            keep[at + 1] = False
            sym, owner, rank = sym[keep], owner[keep], rank[keep]
            now = at - np.arange(len(at))
            changed = np.concatenate([now, now[now > 0] - 1])
            rank[changed] = NONE
            changed = changed[changed < len(sym) - 1]
            changed = changed[owner[changed] == owner[changed + 1]]
            rank[changed] = self.rank(sym[changed], sym[changed + 1])
        ids, own = np.concatenate([*done_sym, np.empty(0, np.int64)]), np.concatenate([*done_owner, np.empty(0, np.int32)])
        order = np.argsort(own, kind="stable")
        return ids[order], np.concatenate([[0], np.cumsum(np.bincount(own, minlength=len(words)))])

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, flat, and each text's first one (n + 1 entries)."""
        usual = regex.compile(PATTERN).findall
        odd = re.compile(self.new).search if self.new else lambda _: None
        place: dict[str | int, int] = {}  # pre-tokens, and ids of added tokens
        uses, bounds = [], [0]
        for text in texts:
            parts = self.split_added.split(text) if self.split_added and any(c in text for c in self.added) else [text]
            for k, part in enumerate(parts):
                if k % 2:
                    uses.append(place.setdefault(self.added[part], len(place)))
                else:
                    find = regex.compile(NEWER.replace("{new}", self.new), regex.V1).findall if odd(part) else usual
                    uses += [place.setdefault(t, len(place)) for t in find(part)]
            bounds.append(len(uses))
        ids, first = self.merge([t.encode() if isinstance(t, str) else b"?" for t in place])
        use = np.asarray(uses, np.int64)
        size = np.diff(first)
        for token, at in place.items() if any(isinstance(t, int) for t in place) else ():
            if isinstance(token, int):
                ids[first[at]] = token
        out = ids[ragged(first[:-1][use], size[use])]
        ends = np.concatenate([[0], np.cumsum(size[use])])
        return out, ends[np.asarray(bounds)]

    def decode(self, ids: np.ndarray, bounds: np.ndarray) -> list[bytes]:
        """UTF-8 of the text of each run of ids; bytes that are no UTF-8 become replacement characters."""
        size = np.diff(self.piece_bounds)[ids]
        flat = self.pieces[ragged(self.piece_bounds[ids], size)]
        ends = np.concatenate([[0], np.cumsum(size)])[bounds]
        out = []
        for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            raw = flat[a:b].tobytes()
            out.append(raw.decode("utf-8", "replace").encode())
        return out


def text_runs(texts: list[str | None], limit: int = RUN_CHARS) -> Iterator[list[str]]:
    """Consecutive texts of about `limit` characters together; null is empty."""
    run, size = [], 0
    for text in texts:
        run.append(text or "")
        size += len(run[-1])
        if size >= limit:
            yield run
            run, size = [], 0
    if run:
        yield run


def digest(docs: DataFrame, file: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of every whole text."""
    model = docs.sparkSession.sparkContext.broadcast(Bpe(file or default_file()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for texts in text_runs(batch.column(1).to_pylist()):
                ids, bounds = model.value.encode(texts)
                raw = ids.astype("<u4")
                for a, b, back in zip(bounds[:-1].tolist(), bounds[1:].tolist(), model.value.decode(ids, bounds), strict=True):
                    rows.append((b - a, hashlib.sha256(raw[a:b].tobytes()).hexdigest(), hashlib.sha256(back).hexdigest()))
            n, x, y = zip(*rows, strict=True) if rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(x, pa.string()), pa.array(y, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode(docs: DataFrame, file: str | None = None) -> DataFrame:
    """doc_id and ids (array of int) of every whole text."""
    model = docs.sparkSession.sparkContext.broadcast(Bpe(file or default_file()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = [model.value.encode(texts) for texts in text_runs(batch.column(1).to_pylist())]
            lists = [pa.ListArray.from_arrays(pa.array(b.astype(np.int32)), pa.array(i.astype(np.int32))) for i, b in parts]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.concat_arrays(lists) if lists else pa.array([], pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, file: str | None = None) -> DataFrame:
    """doc_id and text from doc_id and ids."""
    model = encoded.sparkSession.sparkContext.broadcast(Bpe(file or default_file()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(1)
            sizes = [len(x) if x.is_valid else 0 for x in lists]
            bounds = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
            texts = model.value.decode(np.asarray(lists.flatten(), np.int64), bounds)
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array([t.decode() for t in texts], pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def op9_bpe_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(table(spark, sf_dir, "documents"))


def stage_encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The encoded form of every document: number of ids and digests of ids and decoded text."""
    return digest(docs)
