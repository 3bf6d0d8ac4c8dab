"""BPE by a tokenization automaton: merges become gadgets, words become paths.

The automaton reads tokens. Before any merge it has one state and an arc for
each base symbol. Compiling the merge of a and b into c puts a gadget behind
every a-arc: the a-arcs get a state of their own, like the one they led to but
without its b-arc, and a c-arc beside each of them leads to where the b-arc
went. After all merges the accepted token sequences are exactly the
tokenizations, so a word, and every prefix of it, has one path.

Where an arc leads depends on its token alone, so the table of transitions is
one array of next states by token, and a bit for each token and state: whether
the state has the arc.
"""

from __future__ import annotations

import hashlib
import json
import sys
import unicodedata
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import regex
from pyspark.sql import DataFrame

#: Fixed value: what the vocabulary's pre-split keeps.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Fixed value: white space in the Unicode sense (Python's own \s has four code points more).
SPACE = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
END = "</w>"
#: Words a worker remembers; beyond it the memory starts anew.
REMEMBERED = 200_000


def byte_symbols() -> dict[str, str]:
    """Printable stand-in -> the code point of the byte it stands for.

    Rule of byte-level vocabularies: visible Latin-1 characters stand for
    themselves, the other bytes, in order, for the code points from 256 on.
    """
    own = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    rest = [b for b in range(256) if b not in set(own)]
    return {chr(b): chr(b) for b in own} | {chr(256 + i): chr(b) for i, b in enumerate(rest)}


class Automaton:
    """Encodes pre-split words by transitions of the compiled automaton."""

    def __init__(self, vocab: dict[str, int], merges: list[tuple[str, str]], suffix: str = END) -> None:
        to_byte = byte_symbols()
        plain = lambda s: "".join(to_byte[c] for c in s)
        self.labels = [""] * (max(vocab.values(), default=-1) + 1)
        for label, i in vocab.items():
            self.labels[i] = label
        self.suffix = suffix
        self.compile([(vocab[a], vocab[b], vocab[a + b]) for a, b in merges])
        self.inner: dict[str, int] = {}
        self.final: dict[str, int] = {}
        for label, i in vocab.items():
            if not self.table[self.row[i]].any():
                continue  # no path reaches it
            if suffix and label.endswith(suffix) and label != suffix:
                self.final[plain(label[: -len(suffix)])] = i
            else:
                self.inner[plain(label)] = i
        self.longest = max(map(len, [*self.inner, *self.final]), default=1)
        self.after = self.after.tolist()
        self.bits, self.stride = memoryview(self.table).cast("B"), self.table.shape[1]
        self.row = [r * self.stride for r in self.row]

    def compile(self, merges: list[tuple[int, int, int]]) -> None:
        """One gadget a merge, in order. A state that only a's arcs enter is changed in place, others are copied."""
        count, made = len(self.labels), {c for _, _, c in merges}
        base = [t for t in range(count) if t not in made]
        places = np.zeros(count, np.int64)  # tokens by age, so that a copied state touches only those that are there yet
        places[[*base, *dict.fromkeys(c for _, _, c in merges)]] = np.arange(count)
        table = np.zeros((1, count), np.uint64)  # 64 states a row: a state and a token are a bit
        table[0, : len(base)] = 1
        after = np.zeros(count, np.int32)
        entered, there = [len(base) + 1], len(base)  # how many tokens lead to a state (and the start, to the first); tokens so far
        one = [np.uint64(1 << k) for k in range(64)]
        for a, b, c in merges:
            left, right, new = places[a], places[b], places[c]
            there, old, to = max(there, new + 1), int(after[a]), int(after[b])
            if not table[old >> 6, right] & one[old & 63] or not table[:, left].any():
                continue  # no path has b behind a
            entered[to] += 1
            after[c] = to
            if entered[old] > 1:
                own = len(entered)
                if own >> 6 >= len(table):
                    table = np.concatenate([table, np.zeros((min(len(table), 64), count), np.uint64)])
                held = (table[old >> 6, :there] >> np.uint64(old & 63)) & one[0]
                table[own >> 6, :there] |= held << np.uint64(own & 63)
                entered[old] -= 1
                entered.append(1)
                after[a] = own
            own = int(after[a])
            table[own >> 6, right] &= ~one[own & 63]
            table[:, new] = table[:, left]
        # Many tokens are arcs of the same states: each such set is kept once, and a token points to its own.
        found: dict[bytes, int] = {}
        used = table[: len(entered) // 64 + 1]
        self.row = [found.setdefault(used[:, p].astype("<u8").tobytes(), len(found)) for p in places.tolist()]
        self.table = np.frombuffer(b"".join(found), np.uint8).reshape(len(found), -1)
        self.after, self.states = after, len(entered)

    def has_arc(self, state: int, token: int) -> bool:
        return bool(self.bits[self.row[token] + (state >> 3)] >> (state & 7) & 1)

    def encode_word(self, word: str) -> list[int]:
        """``word``: one code point a byte. Every prefix has one path: its last token and the state behind it are kept."""
        n, longest, inner, after, bits, row = len(word), self.longest, self.inner, self.after, self.bits, self.row
        state, last, came = [0] * (n + 1), [-1] * (n + 1), [0] * (n + 1)
        for end in range(1, n + 1):
            arcs = self.final if end == n and self.suffix else inner
            for start in range(max(0, end - longest), end):
                token = arcs.get(word[start:end])
                if token is not None and bits[row[token] + (state[start] >> 3)] >> (state[start] & 7) & 1:
                    state[end], last[end], came[end] = after[token], token, start
                    break
        path, at = [], n
        while at:
            path.append(last[at])
            at = came[at]
        return path[::-1]


class Tokenizer:
    """Normalisation, pre-split, automaton and labels of a word-end BPE vocabulary file."""

    def __init__(self, stored: bytes) -> None:
        told = json.loads(stored)
        model = told["model"]
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.automaton = Automaton(model["vocab"], merges, model.get("end_of_word_suffix") or "")
        self.added = {x["content"]: x["id"] for x in told["added_tokens"]}
        self.label = {i: s for i, s in enumerate(self.automaton.labels)} | {i: s for s, i in self.added.items()}
        self.special = regex.compile("|".join(regex.escape(s) for s in sorted(self.added, key=len, reverse=True)) or r"(?!)")
        self.words = regex.compile(WORDS.replace(r"\s", SPACE))
        self.memory: dict[str, tuple[int, str, str]] = {}

    def normalise(self, text: str) -> str:
        if text.isascii():
            return text.lower()
        # Letter by letter: a sigma at a word's end is like any other.
        return unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()

    def known(self, word: str) -> tuple[int, str, str]:
        raw = word if word.isascii() else word.encode("utf-8").decode("latin-1")
        ids = self.automaton.encode_word(raw)
        if len(self.memory) >= REMEMBERED:
            self.memory.clear()
        found = (len(ids), " ".join(map(str, ids)), " ".join(self.label[i] for i in ids))
        self.memory[word] = found
        return found

    def pieces(self, text: str) -> Iterator[tuple[int, str, str]]:
        """(tokens, ids, labels) of each word of the text, in order."""
        at = 0
        for hit in [*self.special.finditer(text), None]:
            memory, known = self.memory, self.known
            for word in self.words.findall(self.normalise(text[at : hit.start() if hit else len(text)])):
                yield memory.get(word) or known(word)
            if hit:
                yield 1, str(self.added[hit[0]]), hit[0]
                at = hit.end()

    def encode(self, text: str) -> list[int]:
        return [int(i) for _, ids, _ in self.pieces(text) for i in ids.split()]

    def decode(self, ids: list[int]) -> str:
        return " ".join(self.label[i] for i in ids)


_loaded: dict[str, Tokenizer] = {}


def tokenizer(stored: bytes) -> Tokenizer:
    """The tokenizer of a vocabulary file's content, compiled once in a process."""
    name = hashlib.sha256(stored).hexdigest()
    if name not in _loaded:
        _loaded[name] = Tokenizer(stored)
    return _loaded[name]


def encode_rows(docs: DataFrame, path: str, with_ids: bool = True) -> DataFrame:
    """(doc_id, n_tokens, ids, ids_sha256, decoded_sha256), one row a row; digests are made where the ids are.

    The vocabulary file is read by the driver and sent to the executors; its
    size has nothing to do with the corpus. A null text is empty and has no
    tokens; a null or repeated id is handed through; an empty table gives no
    rows; other columns are not read.
    """
    schema = f"doc_id long, n_tokens long, {'ids array<int>, ' if with_ids else ''}ids_sha256 string, decoded_sha256 string"
    stored = docs.sparkSession.sparkContext.broadcast(Path(path).read_bytes())

    def run(batches):
        import pyarrow as pa

        coder = tokenizer(stored.value)
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):  # ids take more room than texts
                batch = whole.slice(at, 1000)
                counts, lists, first, second = [], [], [], []
                for text in batch.column("text").to_pylist():
                    found = list(coder.pieces(text))
                    ids = " ".join([x for _, x, _ in found])
                    counts.append(sum([n for n, _, _ in found]))
                    first.append(hashlib.sha256(ids.encode()).hexdigest())
                    second.append(hashlib.sha256(" ".join([x for _, _, x in found]).encode()).hexdigest())
                    if with_ids:
                        lists.append(np.fromstring(ids, np.int32, sep=" "))
                arrays = [batch.column("doc_id"), pa.array(counts, pa.int64()), pa.array(first, pa.string()), pa.array(second, pa.string())]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    ends = np.cumsum([0, *map(len, lists)])
                    flat = np.concatenate(lists) if lists else np.zeros(0, np.int32)
                    arrays.insert(2, pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.int32())))
                    names.insert(2, "ids")
                yield pa.RecordBatch.from_arrays(arrays, names=names)

    return docs.selectExpr("cast(doc_id AS long) AS doc_id", "coalesce(text, '') AS text").mapInArrow(run, schema)


def token_report(docs: DataFrame, path: str) -> DataFrame:
    """As ``encode_rows``, without the ids themselves."""
    return encode_rows(docs, path, with_ids=False)


def public_path(name: str = "word_bpe_49k.json") -> str:
    """Where the installed vocabulary file is; its folder is not part of this repository."""
    from grainwise import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


if __name__ == "__main__":
    print(tokenizer(Path(public_path()).read_bytes()).encode(" ".join(sys.argv[1:])))
