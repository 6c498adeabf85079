"""Byte-level BPE, encoded by merge rounds over a flat array of many words.

The symbols of all words of a batch lie in one array. A round looks up every adjacent pair inside a
word by binary search in the sorted pair keys, takes each word's lowest rank, merges that pair
wherever it occurs in the word (left to right, without overlap) and closes the gaps. Words without a
known pair leave the array. As a merge that uses a token always ranks after the merge that makes it,
this equals merging one occurrence at a time.

Words repeat, so their ids are kept in a table of bounded size; what isn't there is encoded in one
batch for some MB of text.

Defined cases: a null text counts as empty and has no ids. The text of an added token (such as an
end-of-text mark) is cut out first and becomes its own id, as the tokenizers library does. Very long
texts are worked off in runs of words. Repeated rows give repeated results, an empty table none;
extra columns are not looked at.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator
from functools import lru_cache
from itertools import compress, count, islice, repeat
from operator import is_

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from subspace.llm.arrow_rows import RowBuffer, pieces
from subspace.runtime import ship

#: Pattern of the pre-tokenizer (fixed value of the byte-level family). White space is spelled out as the
#: Unicode property, as regex's own class has four control characters more.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
#: Texts of these characters alone (Latin letters, ASCII, common quotes and dashes) are split by the same
#: pattern in the standard library's faster matcher, where letters and digits can be written as ranges.
LATIN = "A-Za-zªµºÀ-ÖØ-öø-ʯ"
PLAIN_TEXT = re.compile(rf"[\t\n\r -~¡«»¿‐-‧{LATIN}]*")
PLAIN_WORDS = re.compile(rf" ?[{LATIN}]+|'s|'t|'re|'ve|'m|'ll|'d| ?[0-9]+| ?[^\s0-9{LATIN}]+|\s+(?!\S)|\s+")
NO_RANK = np.iinfo(np.int64).max
#: Words kept, and the length up to which a word is kept: a bound on a worker's memory.
KEPT_WORDS, KEPT_CHARS = 300_000, 64
RUN_WORDS = 200_000
MAX_VOCABULARY_BYTES = 32 << 20


def byte_letters() -> dict[str, int]:
    """The family's rule for writing bytes as visible letters: printable Latin-1 stands for itself, the
    others get the letters from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters = {chr(b): b for b in plain}
    letters.update({chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))})
    return letters


class Vocabulary:
    def __init__(self, spec: dict):
        letters = byte_letters()
        ids = spec["model"]["vocab"]
        self.size = max([*ids.values(), *(t["id"] for t in spec["added_tokens"])]) + 1
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.bytes = [b""] * self.size
        for token, i in ids.items():
            self.bytes[i] = bytes(letters[c] for c in token) if all(c in letters for c in token) else token.encode()
        for token, i in self.added.items():
            self.bytes[i] = token.encode()
        self.decimal = [str(i) for i in range(self.size)]
        self.of_byte = np.zeros(256, np.int64)
        for letter, b in letters.items():
            self.of_byte[b] = ids.get(letter, 0)
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        keys = np.array([ids[a] * self.size + ids[b] for a, b in merges], np.int64)
        made = np.array([ids[a + b] for a, b in merges], np.int64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks, self.made = keys[order], order.astype(np.int64), made[order]
        self.cut = regex.compile("|".join(regex.escape(t) for t in sorted(self.added, key=len, reverse=True))) if self.added else None
        self.words = regex.compile(WORDS)

    def encode_words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words one after another, and the offset of each word in them."""
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        flat = np.frombuffer(b"".join(words), np.uint8)
        symbols, owner = self.of_byte[flat], np.repeat(np.arange(len(words)), lengths)
        done_symbols, done_owner = [], []
        pair = np.full(symbols.size, -1)  # index into the pair table of the symbol and the next one, or -1
        stale = np.arange(symbols.size)
        while symbols.size:
            self._look_up(symbols, owner, pair, stale)
            rank = np.where(pair >= 0, self.ranks[pair], NO_RANK)
            starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            lowest = np.minimum.reduceat(rank, starts)
            lowest = np.repeat(lowest, np.diff(np.r_[starts, symbols.size]))
            merging = np.flatnonzero((rank == lowest) & (pair >= 0))
            if not merging.size:
                break
            # in a run of touching candidates every second one merges, from the left
            first = np.r_[True, np.diff(merging) != 1]
            run = np.maximum.accumulate(np.where(first, np.arange(merging.size), 0))
            merging = merging[(np.arange(merging.size) - run) % 2 == 0]
            symbols[merging] = self.made[pair[merging]]
            keep = np.ones(symbols.size, bool)
            keep[merging + 1] = False
            finished = keep & (lowest == NO_RANK)
            if finished.any():
                done_symbols.append(symbols[finished])
                done_owner.append(owner[finished])
                keep &= ~finished
            moved = np.cumsum(keep) - 1
            symbols, owner, pair = symbols[keep], owner[keep], pair[keep]
            touched = np.zeros(symbols.size + 1, bool)
            touched[moved[merging]] = True
            touched[moved[merging] - 1] = True  # -1 is the spare place at the end
            stale = np.flatnonzero(touched[:-1])
        owner = np.concatenate([*done_owner, owner])
        symbols = np.concatenate([*done_symbols, symbols])[np.argsort(owner, kind="stable")]
        return symbols.astype("<u4"), np.r_[0, np.cumsum(np.bincount(owner, minlength=len(words)))]

    def _look_up(self, symbols: np.ndarray, owner: np.ndarray, pair: np.ndarray, at: np.ndarray) -> None:
        """Set ``pair`` anew at the given places."""
        last = symbols.size - 1
        pair[at[at == last]] = -1
        at = at[at < last]
        key = symbols[at] * self.size + symbols[at + 1]
        found = np.minimum(np.searchsorted(self.keys, key), self.keys.size - 1)
        pair[at] = np.where((self.keys[found] == key) & (owner[at] == owner[at + 1]), found, -1)

    def decode(self, ids: np.ndarray) -> bytes:
        """The text of the ids in UTF-8; bytes that are no UTF-8 become the replacement character."""
        table = self.bytes
        raw = b"".join([table[i] for i in ids.tolist()])
        return raw.decode("utf-8", "replace").encode()


@lru_cache(maxsize=4)
def vocabulary(raw: bytes) -> Vocabulary:
    return Vocabulary(json.loads(raw))


def read_vocabulary(path: str) -> bytes:
    """The tokenizer file as the driver has it. It goes to the workers with the kernel, within a checked bound."""
    with open(path, "rb") as f:
        raw = f.read(MAX_VOCABULARY_BYTES + 1)
    if len(raw) > MAX_VOCABULARY_BYTES:
        raise ValueError(f"{path} is over {MAX_VOCABULARY_BYTES} bytes")
    return raw


class Encoder:
    """Texts to ids, with a table of the words seen."""

    def __init__(self, vocab: Vocabulary):
        self.vocab = vocab
        self.known: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}  # the table before the last change; words in use move over

    def _runs(self, text: str) -> Iterator[list[str] | bytes]:
        """Runs of words, and the ids of added tokens in between."""
        at = 0
        for mark in self.vocab.cut.finditer(text) if self.vocab.cut else ():
            yield from self._words(text[at : mark.start()])
            yield np.array([self.vocab.added[mark[0]]], "<u4").tobytes()
            at = mark.end()
        yield from self._words(text[at:] if at else text)

    def _words(self, text: str) -> Iterator[list[str]]:
        pattern = PLAIN_WORDS if PLAIN_TEXT.fullmatch(text) else self.vocab.words
        if len(text) < 4 * RUN_WORDS:
            if text:
                yield pattern.findall(text)
            return
        found = pattern.finditer(text)
        while run := [m[0] for m in islice(found, RUN_WORDS)]:
            yield run

    def _turn(self) -> None:
        if len(self.known) > KEPT_WORDS:
            self.older, self.known = self.known, {}

    def _learn(self, words: set[str]) -> list[str]:
        """Enter unknown words into the table; returns the long ones, which the caller takes out again."""
        new = list(words)
        if self.older:
            self.known.update((w, self.older[w]) for w in new if w in self.older)
            new = [w for w in new if w not in self.older]
        if new:
            ids, ends = self.vocab.encode_words([w.encode("utf-8", "replace") for w in new])
            raw, ends = ids.tobytes(), (ends * 4).tolist()
            self.known.update((w, raw[a:b]) for w, a, b in zip(new, ends, ends[1:], strict=False))
        return [w for w in new if len(w) > KEPT_CHARS]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian 32-bit ids of each text. Texts are meant to be some MB together."""
        if sum(map(len, texts)) > 32 * RUN_WORDS:
            return [b"".join(self._joined(self._runs(t))) for t in texts]
        self._turn()
        get, unknown = self.known.get, set()
        looked, gaps = [], []
        for text in texts:
            parts = []
            for run in self._runs(text):
                if not isinstance(run, bytes):
                    ids = list(map(get, run))
                    if None in ids:
                        absent = list(compress(count(), map(is_, ids, repeat(None))))
                        words = [run[i] for i in absent]
                        unknown.update(words)
                        gaps.append((ids, absent, words))
                        run = ids
                    else:
                        run = b"".join(ids)
                parts.append(run)
            looked.append(parts)
        long = self._learn(unknown)
        for ids, absent, words in gaps:
            for i, word in zip(absent, words, strict=True):
                ids[i] = self.known[word]
        out = [b"".join([run if isinstance(run, bytes) else b"".join(run) for run in parts]) for parts in looked]
        for word in long:
            del self.known[word]
        return out

    def _joined(self, runs: Iterator[list[str] | bytes]) -> Iterator[bytes]:
        for run in runs:
            if isinstance(run, bytes):
                yield run
                continue
            self._turn()
            long = self._learn(set(run).difference(self.known))
            yield b"".join(map(self.known.__getitem__, run))
            for word in long:
                del self.known[word]


@lru_cache(maxsize=2)
def encoder(raw: bytes) -> Encoder:
    """The encoder of this worker process; later tasks find its table filled."""
    return Encoder(vocabulary(raw))


FACTS = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])


def encode_batches(batches: Iterator[pa.RecordBatch], raw: bytes) -> Iterator[tuple[list, list[bytes], Vocabulary]]:
    """Ids of the rows ``doc_id, text`` of a partition, some MB of text at a time."""
    own = encoder(raw)
    for batch in batches:
        for part in pieces(batch, "text", 2 << 20):
            yield part.column(0).to_pylist(), own.encode([t or "" for t in part.column(1).to_pylist()]), own.vocab


def encode_texts(docs: DataFrame, path: str) -> DataFrame:
    """``doc_id, ids`` (array of int) for ``doc_id, text``."""
    ship(docs.sparkSession)
    raw = read_vocabulary(path)
    schema = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = RowBuffer(schema)
        for keys, encoded, _ in encode_batches(batches, raw):
            for key, ids in zip(keys, encoded, strict=True):
                out.add((key, np.frombuffer(ids, "<u4").astype(np.int32)), len(ids) + 16)
                if out.full:
                    yield out.take()
        if out.bytes:
            yield out.take()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>")


def decode_ids(encoded: DataFrame, path: str) -> DataFrame:
    """``doc_id, text`` for ``doc_id, ids``. A null list gives an empty text."""
    ship(encoded.sparkSession)
    raw = read_vocabulary(path)
    schema = pa.schema([("doc_id", pa.int64()), ("text", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab, out = vocabulary(raw), RowBuffer(schema)
        for batch in batches:
            for key, ids in zip(batch.column(0), batch.column(1), strict=True):
                text = vocab.decode(ids.values.to_numpy(zero_copy_only=False) if ids.is_valid else np.empty(0, np.int32))
                out.add((key.as_py(), text.decode()), len(text) + 16)
                if out.full:
                    yield out.take()
        if out.bytes:
            yield out.take()

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """Encode and decode in one pass: number of ids, digest of the ids, digest of the decoded text."""
    ship(docs.sparkSession)
    raw = read_vocabulary(path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = RowBuffer(FACTS)
        for keys, encoded, vocab in encode_batches(batches, raw):
            for key, ids in zip(keys, encoded, strict=True):
                numbers = np.frombuffer(ids, "<u4")
                decimal = ",".join([vocab.decimal[i] for i in numbers.tolist()])
                out.add((key, numbers.size, hashlib.sha256(decimal.encode()).hexdigest(), hashlib.sha256(vocab.decode(numbers)).hexdigest()), 256)
            if out.full:
                yield out.take()
        if out.bytes:
            yield out.take()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def default_path() -> str:
    from subspace import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op6_bpe_rounds(spark, sf_dir: str) -> DataFrame:
    """Every text of ``documents`` encoded and decoded."""
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), default_path())
