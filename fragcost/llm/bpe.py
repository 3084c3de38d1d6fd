"""Token counts and token ids of a byte-pair vocabulary file (a ``tokenizers`` JSON).

``TokenCounter`` counts by merging: a heap of adjacent pairs by rank and a linked list of symbols; the count
of a word is its first symbols less its merges, and no identifier is made. ``TokenIds`` asks the library for
identifiers, once per distinct piece of text between spaces. Neither normalisation nor splitting ever joins
text across a space, so texts are cut at spaces and each distinct cut is worked out once.
"""

from __future__ import annotations

import heapq
import json
import os
import re
from array import array
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
CUT = 1 << 20
KEEP = 400_000


#: Letters that normalisation leaves alone: lower-case ASCII and Latin-1.
_SIMPLE = re.compile("[a-zß-öø-ÿ]+")
_TAIL = ".,!?;:"


def _letters() -> dict[int, str]:
    """The printable letter of each byte, by the rule of byte-level vocabularies: printable bytes stand for themselves, the others for 256, 257 and so on."""
    own = [b for b in range(256) if 0x21 <= b <= 0x7E or 0xA1 <= b <= 0xAC or 0xAE <= b]
    out = {b: chr(b) for b in own}
    return out | {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in out)}


_LETTER = _letters()


def _spelled(word: str) -> str:
    return word if word.isascii() else "".join(map(_LETTER.__getitem__, word.encode()))


def _cuts(text: str) -> Iterator[list[str]]:
    """The pieces between single spaces or line ends, in lists of about CUT characters' worth.

    Texts are lowered first, as the vocabulary's normaliser does anyway, unless that could make a special token or
    meets the one letter that the two lower differently.
    """
    if "<|" not in text and "Σ" not in text:
        text = text.lower()
    text = text.replace("\n", " ")
    if len(text) <= CUT:
        yield text.split(" ")
        return
    lo = 0
    while lo < len(text):
        hi = text.find(" ", lo + CUT)
        hi = len(text) if hi < 0 else hi
        yield text[lo:hi].split(" ")
        lo = hi + 1


class TokenCounter:
    """Counts tokens of one vocabulary; strings of special tokens count one each, as in the library."""

    def __init__(self, vocab: str):
        from tokenizers import Tokenizer

        self._tool = Tokenizer.from_file(vocab)
        with open(vocab, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self._end = model.get("end_of_word_suffix") or ""
        self._ids = model["vocab"]
        self._merge = {}
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self._merge[self._ids[a], self._ids[b]] = rank, self._ids[a + b]
        self._special = [t["content"] for t in spec["added_tokens"]]
        self._cache: dict[str, int] = {"": 0}
        self._words: dict[str, int] = {}

    def word(self, word: str) -> int:
        """Tokens of one word of byte letters: lowest-rank adjacent pair first, leftmost on ties."""
        n = len(word)
        if n < 2:
            return n
        ids = self._ids
        sym = [ids[c] for c in word[:-1]]
        sym.append(ids[word[-1] + self._end])
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        merge = self._merge
        heap = [(m[0], i, m[1], sym[i], sym[i + 1]) for i in range(n - 1) if (m := merge.get((sym[i], sym[i + 1])))]
        heapq.heapify(heap)
        left = n
        while heap:
            _, i, new, a, b = heapq.heappop(heap)
            j = after[i]
            if sym[i] != a or j >= n or sym[j] != b:
                continue
            sym[i], sym[j] = new, -1
            left -= 1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                if m := merge.get((new, sym[k])):
                    heapq.heappush(heap, (m[0], i, m[1], new, sym[k]))
            h = before[i]
            if h >= 0 and (m := merge.get((sym[h], new))):
                heapq.heappush(heap, (m[0], h, m[1], sym[h], new))
        return left

    def _plain(self, piece: str) -> int:
        total, words = 0, self._words
        for w, _ in self._tool.pre_tokenizer.pre_tokenize_str(self._tool.normalizer.normalize_str(piece)):
            n = words.get(w)
            if n is None:
                if len(words) > KEEP:
                    words.clear()
                n = words[w] = self.word(w)
            total += n
        return total

    def _piece(self, piece: str) -> int:
        body = piece.rstrip(_TAIL)
        if body and _SIMPLE.fullmatch(body):
            n = self._words.get(body)
            if n is None:
                if len(self._words) > 2 * KEEP:
                    self._words.clear()
                n = self._words[body] = self.word(_spelled(body))
            return n if len(body) == len(piece) else n + self._tail(piece[len(body):])
        for s in self._special:
            if s in piece:
                parts = piece.split(s)
                return len(parts) - 1 + sum(map(self._piece, parts))
        return self._plain(piece) if piece else 0

    def _tail(self, tail: str) -> int:
        n = self._cache.get(tail)
        if n is None:
            n = self._cache[tail] = self._plain(tail)
        return n

    def count(self, text: str) -> int:
        total, cache = 0, self._cache
        for pieces in _cuts(text):
            try:
                total += sum(map(cache.__getitem__, pieces))
            except KeyError:
                for p in pieces:
                    n = cache.get(p)
                    if n is None:
                        if len(cache) > KEEP:
                            cache.clear()
                        n = self._piece(p)
                        if len(p) < 64:
                            cache[p] = n
                    total += n
        return total


class TokenIds:
    """Token identifiers of whole texts as little-endian unsigned 32-bit integers."""

    def __init__(self, vocab: str):
        from tokenizers import Tokenizer

        self._tool = Tokenizer.from_file(vocab)
        self._model = self._tool.model
        self._cache: dict[str, bytes] = {"": b""}
        self._words: dict[str, bytes] = {}

    def _library(self, piece: str) -> bytes:
        return array("I", self._tool.encode(piece, add_special_tokens=False).ids).tobytes()

    def _piece(self, piece: str) -> bytes:
        """One piece: a word of simple letters goes straight to the library's model, what may follow it and anything else to the whole library."""
        body = piece.rstrip(_TAIL)
        if not body or not _SIMPLE.fullmatch(body):
            return self._library(piece)
        got = self._words.get(body)
        if got is None:
            if len(self._words) > 2 * KEEP:
                self._words.clear()
            got = self._words[body] = array("I", [t.id for t in self._model.tokenize(_spelled(body))]).tobytes()
        if len(body) == len(piece):
            return got
        tail = piece[len(body):]
        if tail not in self._cache:
            self._cache[tail] = self._library(tail)
        return got + self._cache[tail]

    def ids(self, text: str) -> bytes:
        out, cache = [], self._cache
        for pieces in _cuts(text):
            if len(cache) > KEEP:
                cache.clear()
                cache[""] = b""
            long = {}
            for p in set(pieces):
                if p not in cache:
                    (cache if len(p) < 64 else long)[p] = self._piece(p)
            out.append(b"".join([cache[p] if p in cache else long[p] for p in pieces] if long else map(cache.__getitem__, pieces)))
        return b"".join(out)


_tools: dict[tuple, object] = {}


def tool(kind: type, vocab: str):
    """One tool of a kind and vocabulary for each Python worker."""
    if (kind, vocab) not in _tools:
        _tools[kind, vocab] = kind(vocab)
    return _tools[kind, vocab]


def token_counts(docs: DataFrame, vocab: str, limit: int = 2048) -> DataFrame:
    """Bytes and tokens of every text: doc_id, n_bytes, n_tokens, over_limit (n_tokens > limit).

    One narrow pass, no shuffle. A null text counts as empty (0 bytes, 0 tokens); a null doc_id and repeated
    rows give a row each; other columns are not read.
    """

    def count(batches):
        counter = tool(TokenCounter, vocab)
        for batch in batches:
            size, n = [], []
            for x in batch.column("text"):
                t = x.as_py() or ""
                size.append(len(t.encode()))
                n.append(counter.count(t))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").cast(pa.int64()), pa.array(size, pa.int64()), pa.array(n, pa.int64()), pa.array([k > limit for k in n], pa.bool_())],
                ["doc_id", "n_bytes", "n_tokens", "over_limit"],
            )

    return docs.select("doc_id", "text").mapInArrow(count, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
