"""Byte-level BPE: a lazily determinised finite-state transducer and a streaming decoder.

Encoding. A byte string has one encoding, and a token sequence is that encoding
exactly if every two neighbouring tokens encode to themselves. So the encoding of
a prefix follows from the prefixes one token shorter, and reading a byte only
needs the starts at which a token can still be open, each with the token before it.
A state of the transducer is that list of open starts; a step reads a byte and tells the
last token of all that was read by then. States and steps are made when first reached;
those not taken any more go when a bound is met, and the hot ones stay. Tokens are emitted
up to the place on which all open starts agree, and all of them at a piece's end. The work is
linear in the bytes of a piece. Encodings of common pieces are remembered.

Decoding. The UTF-8 automaton reads the bytes; its state is the character that is cut so far.
It is stepped by whole tokens, whose effect on a state is found once, so portions of
a text never cut a character.

Defined cases: null text encodes as the empty text; empty text gives no ids; ids of
null decode to empty bytes; ids outside the vocabulary raise ValueError. Bytes that
are not UTF-8 decode to U+FFFD in ``decode_stream`` and stay as they are in bytes.
Repeated rows, and columns with any name, pass through unchanged; the new column
replaces one of the same name.
"""

from __future__ import annotations

import base64
import gc
import hashlib
from array import array
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import islice

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Memory bounds of one worker: entries of each generation of remembered pieces, of determined steps, of checked pairs of tokens.
MEMO, STEPS, FITS = 100_000, 400_000, 200_000
#: The same where encoders live as long as their worker, which then has no other work.
LASTING = 250_000


def read_ranks(path: str) -> dict[bytes, int]:
    """Vocabulary of a rank file: a base64 token and its rank on each line."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class Memo(dict):
    """Remembers what ``make`` gave for a key; keys not asked for in a generation go."""

    def __init__(self, make, most: int = MEMO):
        super().__init__()
        self.make, self.most, self.old = make, most, {}

    def __missing__(self, key):
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
        self[key] = value
        return value


class Transducer:
    """Bytes in, token ids out. ``made`` and ``rounds`` count the steps determined and the evictions."""

    def __init__(self, ranks: dict[bytes, int], most: int = STEPS):
        self.ranks, self.most = ranks, most
        self.bytes_of = {i: t for t, i in ranks.items()}
        self.length = {i: len(t) for t, i in ranks.items()}
        self.child: list[dict[int, int]] = [{}]
        self.token = [-1]
        self.depth = [0]
        for text, i in ranks.items():
            node = 0
            for b in text:
                nxt = self.child[node].get(b)
                if nxt is None:
                    nxt = self.child[node][b] = len(self.child)
                    self.child.append({})
                    self.token.append(-1)
                    self.depth.append(self.depth[node] + 1)
                node = nxt
            self.token[node] = i
        self.bits = max(self.bytes_of, default=0).bit_length()
        self.mask = (1 << self.bits) - 1
        start = (0, -1)
        self.number: dict[tuple, int] = {start: 0}
        self.open: dict[int, tuple] = {0: start}
        self.steps: dict[int, int] = {}
        self.cold: dict[int, int] = {}
        self.next = 1
        self.made = self.rounds = 0
        self._fits = Memo(self._goes_on, FITS)

    def merged(self, data: bytes) -> list[int]:
        """Encoding of a few bytes by applying the lowest-ranked merge again and again."""
        rank, never = self.ranks.get, 1 << 60
        cuts = list(range(len(data) + 1))
        pairs = [rank(data[i : i + 2], never) for i in range(len(data) - 1)]
        while pairs:
            best = min(pairs)
            if best == never:
                break
            at = pairs.index(best)
            del cuts[at + 1], pairs[at]
            if at:
                pairs[at - 1] = rank(data[cuts[at - 1] : cuts[at + 1]], never)
            if at < len(pairs):
                pairs[at] = rank(data[cuts[at] : cuts[at + 2]], never)
        return [self.ranks[data[i:j]] for i, j in zip(cuts, cuts[1:])]

    def _goes_on(self, key: int) -> bool:
        """Whether a token encodes to itself, and also behind the one before (none: a piece's start)."""
        last, t = (key >> self.bits) - 1, key & self.mask
        data = self.bytes_of[t]
        if last < 0:
            return self.merged(data) == [t]
        both = self.bytes_of[last] + data
        return both not in self.ranks and self._fits[t] and self.merged(both) == [last, t]

    def _determine(self, state: int, byte: int) -> tuple[tuple, int]:
        """The open starts after ``byte``, and the last token of all that was read by then."""
        hyps, child, token, fits, bits = self.open[state], self.child, self.token, self._fits, self.bits
        open_: list[int] = []
        closed = -1
        for k in range(0, len(hyps), 2):
            nxt = child[hyps[k]].get(byte)
            if nxt is None:
                continue
            last = hyps[k + 1]
            if closed < 0:
                t = token[nxt]
                if t >= 0 and fits[(last + 1) << bits | t]:
                    closed = t
            if child[nxt]:
                open_ += (nxt, last)
        if closed < 0:
            raise ValueError(f"the vocabulary can't express byte {byte}")
        return (*open_, 0, closed), closed

    def _step(self, state: int, byte: int) -> int:
        """The step from ``state``: the next state, and the token that ends at this byte, in one number."""
        key = state << 8 | byte
        hit = self.cold.get(key)
        if hit is None:
            hyps, closed = self._determine(state, byte)
            number = self.number.get(hyps)
            if number is None:
                number = self.number[hyps] = self.next
                self.open[number] = hyps
                self.next += 1
            hit = number << self.bits | closed
            self.made += 1
        if len(self.steps) >= self.most:
            self._evict(hit >> self.bits)
        self.steps[key] = hit
        return hit

    def _evict(self, *needed: int) -> None:
        """Steps not taken since the last eviction go, with the states that no step leads to or from."""
        self.cold, self.steps = self.steps, {}
        live = {0, *needed, *(k >> 8 for k in self.cold), *(v >> self.bits for v in self.cold.values())}
        self.open = {s: self.open[s] for s in live}
        self.number = {h: s for s, h in self.open.items()}
        self.rounds += 1

    def _emit(self, ends: list[int], n: int) -> list[int]:
        """Tokens of the first ``n`` bytes, from the token that ends at each byte."""
        out = []
        while n:
            t = ends[n - 1]
            out.append(t)
            n -= self.length[t]
        out.reverse()
        return out

    def _settled(self, ends: list[int], state: int) -> int:
        """The place up to which all open starts agree on the tokens."""
        places = {len(ends) - self.depth[node] for node in self.open[state][::2]}
        while len(places) > 1:
            last = max(places)
            places.remove(last)
            places.add(last - self.length[ends[last - 1]])
        return places.pop()

    def encode(self, data: bytes, portion: int = 1024) -> list[int]:
        """Ids of one piece; what is settled leaves after each ``portion`` of bytes."""
        whole = self.ranks.get(data)
        if whole is not None:
            return [whole]
        out: list[int] = []
        ends: list[int] = []
        state, steps, bits, mask = 0, self.steps, self.bits, self.mask
        for b in data:
            hit = steps.get(state << 8 | b)
            if hit is None:
                hit = self._step(state, b)
                steps = self.steps
            state = hit >> bits
            ends.append(hit & mask)
            if len(ends) >= portion:
                n = self._settled(ends, state)
                out += self._emit(ends, n)
                del ends[:n]
                portion = max(portion, 2 * len(ends))
        return out + self._emit(ends, len(ends)) if out else self._emit(ends, len(ends))


class Encoder:
    """Texts to ids: pieces by the pattern, each through the transducer, common ones remembered.

    No match of the pattern goes on from a character that is not white space into white
    space, so a text may be cut before any run of white space.
    """

    def __init__(self, ranks: dict[bytes, int], pattern: str, memo: int = MEMO):
        import regex

        self.fst = Transducer(ranks)
        self.pieces = regex.compile(pattern)
        self.runs = regex.compile(r"\s*+\S++|\s++")
        self.double = regex.compile(r"\s\s")
        self.piece = Memo(self._piece, memo)
        self.cut = Memo(self._cut, memo // 3)
        self.word = Memo(lambda w: self._cut(w if w[:1] == "\n" else " " + w), memo)

    def _piece(self, piece: str) -> bytes:
        return array("i", self.fst.encode(piece.encode("utf-8"))).tobytes()

    def _cut(self, chunk: str) -> bytes:
        found = self.pieces.findall(chunk)
        return b"".join([self.piece[p] if len(p) <= 64 else self._piece(p) for p in found])

    def encode(self, text: str | None) -> np.ndarray:
        text = text or ""
        if self.double.search(text):
            parts = [self.cut[c] if len(c) <= 64 else self._cut(c) for c in self.runs.findall(text)]
        else:
            # Single white space only: words are cut at blanks and before new lines.
            words = text.replace("\n", " \n").split(" ")
            first = self._cut(words[0])
            word = self.word
            parts = [word[w] if len(w) <= 64 else word.make(w) for w in words[1:]]
            parts.insert(0, first)
        return np.frombuffer(b"".join(parts), "<i4")


#: UTF-8 states: fixed values. From a lead byte to the continuation bytes still due and the range of the next one.
_LEADS = {
    **{b: (1, 0x80, 0xBF) for b in range(0xC2, 0xE0)},
    0xE0: (2, 0xA0, 0xBF), **{b: (2, 0x80, 0xBF) for b in range(0xE1, 0xF0)}, 0xED: (2, 0x80, 0x9F),
    0xF0: (3, 0x90, 0xBF), **{b: (3, 0x80, 0xBF) for b in range(0xF1, 0xF4)}, 0xF4: (3, 0x80, 0x8F),
}

#: What stands for bytes that are no character.
CUT = "\ufffd"


def read_utf8(pending: bytes, data: bytes) -> tuple[str, bytes]:
    """Run the UTF-8 automaton over ``data`` after a cut character: the characters that end, and the new cut one.

    A sequence that can't go on gives one U+FFFD, and the byte that broke it is read anew.
    """
    text: list[str] = []
    due = code = low = high = 0
    whole = pending + data
    began = 0
    for at, b in enumerate(whole):
        if due:
            if low <= b <= high:
                due, code, low, high = due - 1, code << 6 | b & 0x3F, 0x80, 0xBF
                if not due:
                    text.append(chr(code))
                continue
            text.append(CUT)
            due = 0
        began = at
        if b < 0x80:
            text.append(chr(b))
        elif b in _LEADS:
            due, low, high = _LEADS[b]
            code = b & (0x3F >> due)
        else:
            text.append(CUT)
    return "".join(text), whole[began:] if due else b""


class Utf8Stream:
    """Incremental UTF-8: feed chunks of bytes, get the characters that are whole so far."""

    def __init__(self) -> None:
        self.kept = b""

    def feed(self, chunk: bytes) -> str:
        text, self.kept = read_utf8(self.kept, chunk)
        return text

    def close(self) -> str:
        cut, self.kept = self.kept, b""
        return CUT if cut else ""


class Decoder:
    """Ids to bytes and to text, as a stream: the UTF-8 automaton stepped by whole tokens.

    A state is a cut character (none, or its first bytes). The step of a state by a token is found by
    reading the token's bytes once, and kept.
    """

    def __init__(self, ranks: dict[bytes, int]):
        self.bytes_of = {i: t for t, i in ranks.items()}
        self.bits = max(self.bytes_of, default=0).bit_length()
        self.cut = [b""]
        self.number = {b"": 0}
        self.steps = Memo(self._step, 1 << 18)
        self.shown = Memo(self._show, 1 << 18)

    @staticmethod
    def _show(raw: bytes) -> str:
        text, cut = read_utf8(b"", raw)
        return text + CUT if cut else text

    def _step(self, key: int) -> tuple[bytes, int]:
        """Bytes of the characters that end with the token, and the next state, shifted."""
        cut, i = self.cut[key >> self.bits], key & ((1 << self.bits) - 1)
        data = self.bytes_of.get(i)
        if data is None:
            raise ValueError(f"id {i} is not in the vocabulary")
        left = read_utf8(cut, data)[1]
        state = self.number.setdefault(left, len(self.cut))
        if state == len(self.cut):
            self.cut.append(left)
        return (cut + data)[: len(cut) + len(data) - len(left)], state << self.bits

    def portions(self, ids: Iterable[int], every: int = 4096) -> Iterator[list[bytes]]:
        """Bytes of ``every`` ids at a time; no portion cuts a character, but the text's own end may."""
        steps, state, ids = self.steps, 0, iter(ids)
        while part := list(islice(ids, every)):
            if min(part) < 0 or max(part) >> self.bits:
                raise ValueError("an id is not in the vocabulary")
            raws = []
            for i in part:
                raw, state = steps[state | i]
                raws.append(raw)
            yield raws
        yield [self.cut[state >> self.bits]]

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join([raw for raws in self.portions(ids) for raw in raws])

    def decode_stream(self, ids: Iterable[int], every: int = 4096) -> Iterator[str]:
        """Text in portions of ``every`` ids; a character is never cut."""
        for raws in self.portions(ids, every):
            yield "".join(map(self.shown.__getitem__, raws))


@lru_cache(maxsize=4)
def _encoder(raw: bytes, pattern: str) -> Encoder:
    enc = Encoder(_parsed(raw), pattern, LASTING)
    # The tables hold no cycles; the collector need not walk them again and again.
    gc.freeze()
    gc.set_threshold(200_000, 20, 100)
    return enc


@lru_cache(maxsize=4)
def _parsed(raw: bytes) -> dict[bytes, int]:
    return {base64.b64decode(a): int(b) for a, b in (line.split() for line in raw.splitlines() if line.strip())}


def _raw(path: str, most_mb: int = 64) -> bytes:
    with open(path, "rb") as f:
        raw = f.read(most_mb * 1_000_000 + 1)
    if len(raw) > most_mb * 1_000_000:
        raise ValueError(f"{path} is over {most_mb} MB, too large to send to every executor")
    return raw


def encode_documents(df: DataFrame, path: str, pattern: str, text: str = "text", out: str = "ids") -> DataFrame:
    """``df`` with ``out array<int>``, the ids of the whole text. The driver reads the rank file and broadcasts it."""
    raw = df.sparkSession.sparkContext.broadcast(_raw(path))

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        enc = _encoder(raw.value, pattern)
        for texts in batches:
            yield pd.Series([enc.encode(t) for t in texts], index=texts.index, dtype=object)

    return df.withColumn(out, F.pandas_udf(run, "array<int>")(F.col(text)))


def decode_documents(df: DataFrame, path: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """``df`` with ``out binary``, the bytes of the ids."""
    raw = df.sparkSession.sparkContext.broadcast(_raw(path))

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        dec = Decoder(_parsed(raw.value))
        for lists in batches:
            yield pd.Series([dec.decode(() if x is None else x.tolist()) for x in lists], index=lists.index, dtype=object)

    return df.withColumn(out, F.pandas_udf(run, "binary")(F.col(ids)))


def digests(df: DataFrame, path: str, pattern: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Ids and decoded bytes of every text, as counts and digests, in one pass: encode, decode the ids, hash both."""
    raw = df.sparkSession.sparkContext.broadcast(_raw(path))
    schema = "n_tokens long, ids_sha256 string, decoded_sha256 string"

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        enc = _encoder(raw.value, pattern)
        dec = Decoder(enc.fst.ranks)
        shown = Memo(str, 1 << 20)
        sha = hashlib.sha256

        def decoded(ids: list[int]) -> str:
            whole = sha()
            for raws in dec.portions(ids):
                whole.update(b"".join(raws))
            return whole.hexdigest()

        for texts in batches:
            rows = []
            for t in texts:
                ids = enc.encode(t).tolist()
                rows.append((len(ids), sha(",".join(map(shown.__getitem__, ids)).encode()).hexdigest(), decoded(ids)))
            yield pd.DataFrame(rows, columns=["n_tokens", "ids_sha256", "decoded_sha256"], index=texts.index)

    return df.select(key, F.pandas_udf(run, schema)(F.col(text)).alias("_d")).select(key, "_d.n_tokens", "_d.ids_sha256", "_d.decoded_sha256")


def encode_checked(df: DataFrame, path: str, pattern: str, text: str = "text", portion: int = 500) -> DataFrame:
    """The columns of ``df`` but ``text``, with ``n_tokens``, ``ids`` and ``round_trip``: whether the decoded stream is the text.

    Results leave in portions of rows, so that a batch of long texts is never held twice.
    """
    raw = df.sparkSession.sparkContext.broadcast(_raw(path))
    kept = [c for c in df.columns if c not in (text, "n_tokens", "ids", "round_trip")]
    schema = ", ".join([*(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in kept), "n_tokens long, ids array<int>, round_trip boolean"])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc = Encoder(_parsed(raw.value), pattern)  # of this task alone: later stages get the memory back
        dec = Decoder(enc.fst.ranks)
        for pdf in batches:
            for a in range(0, len(pdf), portion):
                part = pdf.iloc[a : a + portion]
                ids = [enc.encode(t) for t in part[text]]
                same = [dec.decode(i.tolist()) == (t or "").encode("utf-8") for i, t in zip(ids, part[text], strict=True)]
                yield part[kept].assign(n_tokens=[len(i) for i in ids], ids=ids, round_trip=same)

    return df.select(*kept, text).mapInPandas(run, schema)
