"""Byte-pair encoding and decoding with a tokenization automaton.

Merges are compiled one after the other into an automaton over tokens. At first one state has an
arc for every byte. The gadget of a merge of u and v gives every state with an arc u an arc uv, to
where v led from there, and sends arcs u to a copy of their target that lacks v, so that u is
never followed by v where the merge would have joined them. All arcs with one label enter one
state, so a state is named after the label that enters it, and a copy differs from its original in
one arc alone; the compiled form keeps these differences.

That automaton is deterministic over tokens. Read byte by byte it is made deterministic too: a row
of the table stands for the arcs that are under way, each from the state where it began, and its
label is the one arc that is complete there, for every byte string has exactly one path. Rows are
made when a byte first leads to them and are then looked up: encoding a word is one transition a
byte, with no search, and the labels are read off from the end. Decoding writes the labels out.
"""

from __future__ import annotations

import gc
import hashlib
import json
import struct
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.llm.common import column_rows, short_batches, table

#: The pattern that a ByteLevel pre-tokenizer with use_regex stands for: one fixed value.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Words whose encodings a worker remembers in each of two generations, so that its memory stays bounded.
REMEMBERED = 120_000
#: Answers about pairs of tokens, and rows of the table, that it holds before it starts them anew.
PAIRS = 200_000
ROWS = 100_000
FOREVER = 1 << 60
#: Where no token has been read yet.
START = (1 << 20) - 1


@cache
def _byte_symbols() -> dict[str, int]:
    """The printable stand-ins for bytes that byte-level vocabularies use."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(others)}


class Automaton:
    """States and arcs of a merge list. tokens: bytes to id; merges: pairs of byte strings."""

    def __init__(self, tokens: dict[bytes, int], merges: list[tuple[bytes, bytes]], specials: dict[str, int]):
        self.bytes_of = {i: t for t, i in tokens.items()} | {i: s.encode() for s, i in specials.items()}
        self.specials = specials
        self.cut = regex.compile("(" + "|".join(regex.escape(s) for s in sorted(specials, key=len, reverse=True)) + ")") if specials else None
        self.words = regex.compile(PATTERN)
        #: Of each token: the parts it was merged from, and when.
        self.left: dict[int, int] = {}
        self.right: dict[int, int] = {}
        self.born: dict[int, int] = {}
        #: When the arc y was taken from the state x: the differences between copies and originals.
        self.removed: dict[int, int] = {}
        self.arcs: dict[int, bool] = {}
        live = {tokens[bytes([b])] for b in range(256) if bytes([b]) in tokens}
        for when, (a, b) in enumerate(merges):
            u, v, uv = tokens[a], tokens[b], tokens[a + b]
            if uv in live or u not in live or v not in live or not self._arc(u, when, v):
                continue  # no state has the arcs that this merge would join
            self.left[uv], self.right[uv], self.born[uv] = u, v, when
            self.removed[u << 20 | v] = when
            live.add(uv)
        #: Arcs by their bytes: children of each node, and the label of the arc that ends there.
        self.child: list[dict[int, int]] = [{}]
        self.ends: list[int] = [-1]
        for token, i in tokens.items():
            if i not in live:
                continue
            node = 0
            for byte in token:
                if byte not in self.child[node]:
                    self.child[node][byte] = len(self.child)
                    self.child.append({})
                    self.ends.append(-1)
                node = self.child[node][byte]
            self.ends[node] = i
        self.size = {i: len(t) for i, t in self.bytes_of.items()}
        self._clear()
        #: Of words: ids joined by commas, bytes that the labels spell, ids as packed 32-bit numbers.
        self.memory: dict[str, tuple[str, bytes, bytes]] = {}
        self.before: dict[str, tuple[str, bytes, bytes]] = {}

    def _arc(self, x: int, when: int, y: int) -> bool:
        """Whether the state entered by x had an arc y just before that merge. A state is a copy of
        the one entered by x's right part, made when x was born; an arc y came where its left part
        was. So one walks down both, and asks whether anything was removed in time. A merge of a
        token with itself takes the arc away before it adds the merged one, hence the <=."""
        removed, left, right, born = self.removed, self.left, self.right, self.born
        while True:
            at, copied = x, FOREVER
            while True:
                if (gone := removed.get(at << 20 | y, FOREVER)) < copied and gone <= when and gone != FOREVER:
                    return False
                if at not in right:
                    break
                copied = min(copied, born[at])
                at = right[at]
            if y not in left:
                return True
            when = min(when, born[y])
            y = left[y]

    def _follows(self, pair: int) -> bool:
        """Whether an arc leads on; pair is the last label and the next one."""
        if len(self.arcs) >= PAIRS:
            self.arcs.clear()
        ok = self.arcs[pair] = self._arc(pair >> 20, FOREVER, pair & 0xFFFFF)
        return ok

    def _clear(self) -> None:
        """The table with its first row only. Of each row: where a byte leads, the label that ends
        there, and the arcs under way, as the state where an arc began and its node."""
        self.step: list[dict[int, int]] = [{}]
        self.label = [-1]
        self.under_way: list[tuple[int, ...]] = [(START << 32,)]
        self.row_of: dict[tuple[int, ...], int] = {}

    def _row(self, row: int, byte: int) -> int:
        """The row to which a byte leads, made if it is new."""
        label, on = -1, []
        for arc in self.under_way[row]:
            node = self.child[arc & 0xFFFFFFFF].get(byte)
            if node is None:
                continue
            state, t = arc >> 32, self.ends[node]
            if t >= 0 and label < 0:
                pair = state << 20 | t
                ok = state == START or self.arcs.get(pair)
                if self._follows(pair) if ok is None else ok:
                    label = t
            if self.child[node]:
                on.append(state << 32 | node)
        if label < 0:
            raise ValueError("a byte has no token")
        on.append(label << 32)
        name = tuple(on)
        at = self.row_of.get(name)
        if at is None:
            at = self.row_of[name] = len(self.step)
            self.step.append({})
            self.label.append(label)
            self.under_way.append(name)
        self.step[row][byte] = at
        return at

    def encode_bytes(self, word: bytes) -> list[int]:
        """The labels of a byte string's path: a transition for each byte, then the labels from the end."""
        if len(self.step) + len(word) > ROWS:
            self._clear()
        step, label, row = self.step, self.label, 0
        seen = []
        for byte in word:
            at = step[row].get(byte)
            row = self._row(row, byte) if at is None else at
            seen.append(label[row])
        out, at = [], len(word)
        while at:
            t = seen[at - 1]
            out.append(t)
            at -= self.size[t]
        out.reverse()
        return out

    def _look_up(self, word: str) -> tuple[str, bytes, bytes]:
        """A word that the young generation lacks: from the old one, or encoded anew. When the young
        generation is full it becomes the old one, so that words in use are never forgotten."""
        known = self.memory.get(word)  # an earlier word of the same text may have brought it
        if known is not None:
            return known
        known = self.before.get(word)
        if known is None:
            ids = self.encode_bytes(word.encode("utf-8", "surrogatepass"))
            known = ",".join(map(str, ids)), b"".join([self.bytes_of[i] for i in ids]), struct.pack(f"<{len(ids)}i", *ids)
        if len(word) <= 48:
            if len(self.memory) >= REMEMBERED:
                self.memory, self.before = {}, self.memory
            self.memory[word] = known
        return known

    def _pieces(self, text: str) -> list[tuple[str, bytes, bytes]]:
        out = []
        for part in self.cut.split(text) if self.cut else (text,):
            if part in self.specials:
                i = self.specials[part]
                out.append((str(i), part.encode(), struct.pack("<i", i)))
            else:
                words = self.words.findall(part)
                known = list(map(self.memory.get, words))
                i = -1
                while True:
                    try:
                        i = known.index(None, i + 1)
                    except ValueError:
                        break
                    known[i] = self._look_up(words[i])
                out += known
        return out

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(b"".join([p[2] for p in self._pieces(text)]), "<i4").tolist()

    def decode(self, ids: list[int]) -> str:
        return b"".join([self.bytes_of[i] for i in ids]).decode("utf-8", "replace")

    def round_trip(self, text: str) -> tuple[bytes, str, str]:
        """The ids as packed numbers and joined by commas, and the text that the path's labels spell."""
        strings, spelled, packed = zip(*self._pieces(text), strict=True) if text else ((), (), ())
        return b"".join(packed), ",".join(strings), b"".join(spelled).decode("utf-8", "replace")


def _check(spec: dict) -> None:
    """Refuses a file with a setting that would give other ids than ours."""
    model, before = spec["model"], spec.get("pre_tokenizer") or {}
    fine = {
        "a byte-level BPE model": model.get("type") == "BPE" and not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges")),
        "a ByteLevel pre-tokenizer with use_regex and without add_prefix_space": before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space", True),
        "a ByteLevel decoder": (spec.get("decoder") or {}).get("type") == "ByteLevel",
        "no normalizer": spec.get("normalizer") is None,
        "no post-processor but ByteLevel": (spec.get("post_processor") or {"type": "ByteLevel"})["type"] == "ByteLevel",
        "added tokens that stand as they are": not any(t.get(k) for t in spec.get("added_tokens", []) for k in ("single_word", "lstrip", "rstrip", "normalized")),
        "a token for every byte": set(_byte_symbols()) <= set(model["vocab"]),
        "ids below 2 ** 20 - 1": max(model["vocab"].values()) < START,
    }
    lacking = [k for k, ok in fine.items() if not ok]
    if lacking:
        raise ValueError("the vocabulary file must have " + "; ".join(lacking))


def compile_vocabulary(raw: bytes) -> Automaton:
    """The automaton of a byte-level vocabulary file in the JSON format of the tokenizers library.
    Truncation and padding are not used; other settings that this module lacks are refused."""
    spec = json.loads(raw)
    _check(spec)
    symbols = _byte_symbols()
    specials = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
    to_bytes = lambda s: bytes([symbols[c] for c in s])
    tokens = {to_bytes(t): i for t, i in spec["model"]["vocab"].items() if t not in specials}
    merges = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
    return Automaton(tokens, [(to_bytes(a), to_bytes(b)) for a, b in merges], specials)


_compiled: dict[str, Automaton] = {}


def _automaton(raw: bytes) -> Automaton:
    """One automaton a worker and vocabulary, compiled at first use."""
    name = hashlib.sha256(raw).hexdigest()
    if name not in _compiled:
        _compiled[name] = compile_vocabulary(raw)
        gc.freeze()  # its tables stay: the collector need not walk them again and again
    return _compiled[name]


def default_vocabulary() -> str:
    from meetwalk import _tokenizer_assets

    return str(_tokenizer_assets.path("byte_bpe_50k.json"))


def encode(docs: DataFrame, vocabulary: str | None = None, ids: bool = True) -> DataFrame:
    """One row per row of docs: doc_id, n_tokens, ids_sha256, decoded_sha256, and the ids
    themselves (token_ids) if wanted. A null text counts as empty: no token. Null and repeated ids
    make no difference: each row has its own result. Other columns are not read. The vocabulary file
    is read by the driver and sent to the workers; its size does not depend on the data."""
    with open(vocabulary or default_vocabulary(), "rb") as f:
        sent = docs.sparkSession.sparkContext.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = _automaton(sent.value)
        sha = lambda s: hashlib.sha256(s.encode("utf-8", "surrogatepass")).hexdigest()
        for doc_ids, texts in column_rows(batches, 64):
            rows = [machine.round_trip(t or "") for t in texts]
            sizes = [len(r[0]) // 4 for r in rows]
            columns = [pa.array(doc_ids, pa.int64()), pa.array(sizes, pa.int64()), pa.array([sha(r[1]) for r in rows]), pa.array([sha(r[2]) for r in rows])]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if ids:
                offsets = np.concatenate(([0], np.cumsum(sizes))).astype(np.int32)
                columns.append(pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join([r[0] for r in rows]), "<i4"))))
                names.append("token_ids")
            yield pa.RecordBatch.from_arrays(columns, names)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", token_ids array<int>" * ids
    return short_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def decode(tokens: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, text) of rows with token_ids; a null list gives a null text."""
    with open(vocabulary or default_vocabulary(), "rb") as f:
        sent = tokens.sparkSession.sparkContext.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = _automaton(sent.value)
        for doc_ids, lists in column_rows(batches, 128):
            yield pa.RecordBatch.from_arrays([pa.array(doc_ids, pa.int64()), pa.array([None if x is None else machine.decode(x) for x in lists], pa.string())], ["doc_id", "text"])

    return short_batches(tokens).select(F.col("doc_id").cast("long").alias("doc_id"), "token_ids").mapInArrow(run, "doc_id long, text string")


def op8_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"), ids=False)
