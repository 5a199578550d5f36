"""SentencePiece encoding by streaming Viterbi, and exact decoding.

The encoder pushes costs forward over character boundaries and keeps only the
boundaries that a piece can still start from, with their back pointers. Whenever all
surviving paths pass one boundary, the ids up to it are final and leave the window.
Characters without a piece become byte pieces, so decoding gives back every text.

Costs of a unigram vocabulary are its negated log probabilities. A merge-ranked
vocabulary has ranks instead; their Zipf cost log(rank + 2) is used, so the result
is the cheapest segmentation, not the one that merging would give. Ties go to the
path whose last piece starts first. Text is not normalised; a space is put before it
and taken off again by decoding.

Defined cases: null and empty texts have no ids; repeated rows are encoded alike; an
empty table gives an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches
from .textarrays import kept, list_column, slices

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
SPACE = "▁"
#: Words after which a worker forgets those not met since as many, the longest it keeps, and
#: how many enter the lanes at once.
CACHE, CACHED_CHARS, WIDTH = 30_000, 48, 1 << 11
#: Characters of texts whose words are looked up together.
GROUP = 1 << 17
#: Characters of a text that enter the stream at a time.
PART = 1 << 12


@dataclass
class Vocabulary:
    """Pieces with spaces as spaces; costs in millionths."""

    costs: dict[str, tuple[int, int] | None]  # None: only a prefix of longer pieces
    byte_ids: list[int]
    byte_cost: int
    longest: int
    spelled: list[bytes]
    splits_at_space: bool = field(default=True)
    _trie: dict | None = field(default=None, repr=False)

    @property
    def trie(self) -> dict:
        """character: (children, cost or -1, id), made where it is used."""
        if self._trie is None:
            self._trie = {}
            for text, known in sorted(self.costs.items()):  # beginnings come first
                children = self._trie
                for c in text[:-1]:
                    children = children[c][0]
                children[text[-1]] = ({}, *(known or (-1, -1)))
        return self._trie


def load_vocabulary(path: str = MODEL) -> Vocabulary:
    """Read on the driver; what tasks get is as large as the vocabulary."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    size = model.vocab_size()
    pieces = [model.id_to_piece(i) for i in range(size)]
    scores = [model.get_score(i) for i in range(size)]
    ranked = all(s == int(s) for s in scores)
    spelled, costs, byte_ids = [b""] * size, {}, [0] * 256
    plain = []
    for i, (piece, score) in enumerate(zip(pieces, scores)):
        if model.is_byte(i):
            byte_ids[int(piece[1:-1], 16)] = i
            spelled[i] = bytes([int(piece[1:-1], 16)])
        elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
            text = piece.replace(SPACE, " ")
            spelled[i] = text.encode()
            plain.append((text, i, score))
    order = sorted(range(len(plain)), key=lambda k: (-plain[k][2], plain[k][1]))
    for rank, k in enumerate(order):
        text, i, score = plain[k]
        costs[text] = (round(1e6 * (math.log(rank + 2) if ranked else -score)), i)
    worst = max(c for c, _ in costs.values())
    for text in list(costs):
        for n in range(1, len(text)):
            costs.setdefault(text[:n], None)
    inside = any(" " in t.lstrip(" ") for t, _, _ in plain)
    return Vocabulary(costs, byte_ids, worst + 10_000_000, max(len(t) for t, _, _ in plain), spelled, not inside)


_FAR = 1 << 62


class Stream:
    """Viterbi over text that arrives in parts. The window holds, from the last committed
    boundary on, the cheapest cost of every boundary that a piece ends at, the boundary it
    starts from and its id; pieces that may still grow keep ``longest`` characters open."""

    __slots__ = ("vocab", "text", "at", "reach", "start", "best", "back", "got")

    def __init__(self, vocab: Vocabulary):
        self.vocab = vocab
        self.text, self.at, self.reach, self.start = "", 0, 0, 0
        self.best, self.back, self.got = [0], [0], [0]

    def feed(self, part: str, ended: bool = False) -> list[int]:
        """Ids that the part, or the end of the text, makes final."""
        text = self.text = self.text + part if self.text else part
        root, best, back, got = self.vocab.trie, self.best, self.back, self.got
        at, reach, n, longest = self.at, self.reach, len(text), self.vocab.longest
        new = n + 1 - len(best)
        best += [_FAR] * new
        back += [0] * new
        got += [0] * new
        out: list[int] = []
        for at in range(at, n if ended else max(at, n - longest + 1)):
            if at == reach:  # the only live boundary: all paths meet here
                self._commit(at, out)
            elif at - self.start >= 4 * longest and at % longest == 0 and (met := self._meeting(at, reach)) > self.start:
                self._commit(met, out)
            here = best[at]
            if here == _FAR:
                continue
            children, k = root, at
            single = False
            while k < n and (node := children.get(text[k])):
                k += 1
                children, cost, got_id = node
                if cost >= 0:
                    if k == at + 1:
                        single = True
                    cost += here
                    if k > reach:
                        reach = k
                    if cost < best[k]:
                        best[k], back[k], got[k] = cost, at, got_id
            if not single:
                raw = text[at].encode("utf-8", "surrogatepass")
                cost, k = here + self.vocab.byte_cost * len(raw), at + 1
                if k > reach:
                    reach = k
                if cost < best[k]:
                    best[k], back[k], got[k] = cost, at, [self.vocab.byte_ids[b] for b in raw]
        else:
            at = n if ended else max(self.at, n - longest + 1)
        if ended:
            self._commit(n, out)
        self.at, self.reach = at, reach
        self._trim()
        return out

    def _commit(self, to: int, out: list[int]) -> None:
        path = []
        k, start, back, got = to, self.start, self.back, self.got
        while k > start:
            ids = got[k]
            if type(ids) is list:
                path += ids[::-1]
            else:
                path.append(ids)
            k = back[k]
        out += path[::-1]
        self.start = to

    def _meeting(self, at: int, reach: int) -> int:
        """The last boundary that all live paths pass."""
        live = sorted(k for k in range(at, reach + 1) if self.best[k] < _FAR)
        while len(live) > 1 and live[-1] > self.start:
            live = sorted({*live[:-1], self.back[live[-1]]})
        return live[0]

    def _trim(self) -> None:
        """Forget what lies before the last committed boundary."""
        if cut := self.start:
            shift = self.best[cut]
            self.best = [b if b == _FAR else b - shift for b in self.best[cut:]]
            self.back = [max(b - cut, 0) for b in self.back[cut:]]
            self.got, self.text = self.got[cut:], self.text[cut:]
            self.at, self.reach, self.start = self.at - cut, self.reach - cut, 0


def encode_stream(vocab: Vocabulary, chunks: Iterable[str]) -> Iterator[list[int]]:
    """Ids of the concatenated chunks, in runs that are final when yielded."""
    stream = Stream(vocab)
    for chunk in chunks:
        for at in range(0, len(chunk), PART):
            if run := stream.feed(chunk[at : at + PART]):
                yield run
    if run := stream.feed("", True):
        yield run


class Lanes:
    """The stream over many short words at once, a lane each: costs are pushed forward from
    one boundary of all lanes to the next, by the same pieces and with the same ties. The
    window is the word."""

    def __init__(self, vocab: Vocabulary):
        self.vocab = vocab
        chars = sorted({c for t in vocab.costs for c in t})
        self.chars = np.array([ord(c) for c in chars], np.uint32)
        at = {c: k for k, c in enumerate(chars)}
        nodes = {t: k for k, t in enumerate(sorted(vocab.costs), 1)}  # 0 is the root
        self.first = np.zeros(len(chars) + 1, np.int64)  # the last one: a character of no piece
        for c in nodes.keys() & at.keys():
            self.first[at[c]] = nodes[c]
        later = sorted((nodes[t[:-1]] * len(chars) + at[t[-1]], k) for t, k in nodes.items() if len(t) > 1)
        keys, children = np.array([*later, (_FAR, 0)], np.int64).T
        self.keys, self.children = keys.copy(), children.copy()
        costs = [(_FAR, -1), *(vocab.costs[t] or (_FAR, -1) for t in nodes)]
        self.costs, self.ids = (x.copy() for x in np.array(costs, np.int64).T)

    def run(self, words: list[str]) -> list[bytes]:
        """Ids of each word."""
        sizes = np.array([len(w) for w in words])
        starts = np.cumsum(sizes) - sizes
        code = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        kind, none = np.searchsorted(self.chars, code), len(self.chars)
        kind[self.chars[np.minimum(kind, none - 1)] != code] = none
        longest = int(sizes.max())
        row, lane = np.arange(len(code)) - np.repeat(starts, sizes), np.repeat(np.arange(len(words)), sizes)
        text, codes = np.full((longest, len(words)), none, np.int64), np.zeros((longest, len(words)), np.int64)
        text[row, lane], codes[row, lane] = kind, code
        best = np.full((longest + 1, len(words)), _FAR, np.int64)
        back, got = np.zeros(best.shape, np.int64), np.zeros(best.shape, np.int64)
        best[0] = 0
        every = np.arange(len(words))
        for at in range(longest):
            every = every[sizes[every] > at]
            lanes, here = every, best[at, every]
            node = self.first[text[at, lanes]]
            for k in range(at + 1, longest + 1):
                more = self.costs[node]
                cost = here + np.where(more == _FAR, 0, more)
                if k == at + 1:  # a character without a piece becomes byte pieces
                    raw, char = more == _FAR, codes[at, lanes]
                    cost += np.where(raw, self.vocab.byte_cost * (1 + (char > 0x7F) + (char > 0x7FF) + (char > 0xFFFF)), 0)
                    found, less = np.where(raw, -1 - char, self.ids[node]), np.flatnonzero(cost < best[k, lanes])
                else:
                    found, less = self.ids[node], np.flatnonzero((more < _FAR) & (cost < best[k, lanes]))
                to = lanes[less]
                best[k, to], back[k, to], got[k, to] = cost[less], at, found[less]
                if k == longest:
                    break
                c = text[k, lanes]
                key = np.where((c < none) & (node > 0), node * none + c, -1)
                place = np.searchsorted(self.keys, key)
                go = np.flatnonzero(self.keys[place] == key)
                if not len(go):
                    break
                lanes, here, node = lanes[go], here[go], self.children[place[go]]
        path = np.zeros((len(words), longest), np.int32)
        many, k, lanes = np.zeros(len(words), np.int64), sizes.copy(), np.flatnonzero(sizes)
        while len(lanes):
            many[lanes] += 1
            path[lanes, longest - many[lanes]] = got[k[lanes], lanes]
            k[lanes] = back[k[lanes], lanes]
            lanes = lanes[k[lanes] > 0]
        spelled = (path < 0).any(axis=1)
        return [(self._bytes(p) if raw else p).tobytes() for p, raw in ((path[i, longest - m :], raw) for i, (m, raw) in enumerate(zip(many.tolist(), spelled.tolist())))]

    def _bytes(self, path: np.ndarray) -> np.ndarray:
        ids: list[int] = []
        for x in path.tolist():
            ids += [x] if x >= 0 else [self.vocab.byte_ids[b] for b in chr(-1 - x).encode("utf-8", "surrogatepass")]
        return np.array(ids, np.int32)


class Encoder:
    """Ids of whole texts as int32 arrays, by the stream. Where no piece goes on after a
    word into a space, all paths meet before each space, so the stream commits there: short
    words that are new run in lanes, and what they gave is kept and used again."""

    def __init__(self, vocab: Vocabulary):
        self.vocab, self.lanes = vocab, Lanes(vocab)
        self.known: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _stream(self, text: str) -> bytes:
        return np.array([i for run in encode_stream(self.vocab, [" ", text]) for i in run], np.int32).tobytes()

    def _group(self, texts: list[str]) -> list[np.ndarray]:
        split = []
        for text in texts:
            words = text.split(" ") if text else []
            if "" in words:  # runs of spaces belong to the word behind them
                words = [w[1:] for w in re.findall(" +[^ ]*", " " + text)]
            split.append(words)
        if len(self.known) > CACHE:
            self.known, self.older = {}, self.known
        known, older = self.known, self.older
        new = set().union(*split).difference(known)
        for word in new & older.keys():
            known[word] = older[word]
        new = sorted((w for w in new if w not in known and len(w) <= CACHED_CHARS), key=len)
        for at in range(0, len(new), WIDTH):
            some = new[at : at + WIDTH]
            known.update(zip(some, self.lanes.run([" " + w for w in some])))
        get, stream = known.get, self._stream
        return [np.frombuffer(b"".join([get(w) or stream(w) for w in words]), np.int32) for words in split]

    def encode_all(self, texts: list[str | None]) -> list[np.ndarray]:
        if not self.vocab.splits_at_space:
            return [np.frombuffer(self._stream(t) if t else b"", np.int32) for t in texts]
        out: list[np.ndarray] = []
        group: list[str] = []
        size = 0
        for text in texts:
            if group and size + len(text or "") > GROUP:
                out += self._group(group)
                group, size = [], 0
            group.append(text or "")
            size += len(text or "")
        return out + self._group(group) if group else out

    def encode(self, text: str | None) -> np.ndarray:
        return self.encode_all([text])[0]


class Decoder:
    def __init__(self, spelled: list[bytes]):
        self.sizes = np.array([len(s) for s in spelled])
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.bytes = np.frombuffer(b"".join(spelled), np.uint8)

    def decode(self, ids: np.ndarray) -> bytes:
        """UTF-8 bytes of ids, without the space put before the text."""
        if not len(ids):
            return b""
        sizes = self.sizes[ids]
        ends = np.cumsum(sizes)
        at = np.repeat(self.starts[ids] - ends + sizes, sizes)
        at += np.arange(len(at))
        return self.bytes[at][1:].tobytes()


def _encode_batches(vocab: Vocabulary):
    name = hashlib.sha256(repr(sorted(vocab.costs.items(), key=str)).encode()).hexdigest()

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoders = kept("pieces")  # words known from one task serve the worker's next
        if name not in encoders:
            encoders[name] = Encoder(vocab)
        encoder, decoder = encoders[name], Decoder(vocab.spelled)
        for batch in slices(batches, owner="pieces"):
            texts = batch.column(1).to_pylist()
            ids = encoder.encode_all(texts)
            same = [decoder.decode(i) == (t or "").encode() for i, t in zip(ids, texts)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([len(i) for i in ids], pa.int64()), list_column(ids, pa.int32()), pa.array(same)], ["doc_id", "n_ids", "ids", "round_trip"])

    return f


def encode_documents(docs: DataFrame, model_path: str = MODEL) -> DataFrame:
    """Per row: doc_id, n_ids, ids and whether decoding gives back the text."""
    bound_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        _encode_batches(load_vocabulary(model_path)), "doc_id long, n_ids long, ids array<int>, round_trip boolean")


def decode_documents(encoded: DataFrame, model_path: str = MODEL) -> DataFrame:
    """doc_id and text of rows with doc_id and ids."""
    spelled = load_vocabulary(model_path).spelled

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(spelled)
        for batch in batches:
            texts = [decoder.decode(np.array(i or [], np.int64)).decode("utf-8", "replace") for i in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(f, "doc_id long, text string")
