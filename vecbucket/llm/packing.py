"""Order-preserving packing of token streams into fixed windows by dynamic programming.

Documents are laid end to end in the order of the input's rows, each followed by an end id. Cuts may fall at the end of a document or
of a sentence; only sentences longer than a window may also be cut inside, on a grid. The cuts chosen minimise padding plus
truncation penalties. A window of n ids is padded by window - n, but by nothing where n is a power of two. So the best predecessor
of a cut j is the minimum of best_i + pos_i over the cuts at most a window back, which a monotone queue keeps at constant amortised
cost a cut, or a cut that lies a power of two back. The ids behind a split's last full cut make no window of their own if that pads
more than it costs to cut them into powers of two, which may fall anywhere, for a penalty a cut.

Each input split packs its own rows, so nothing is shuffled. Windows leave as soon as they are settled: as soon as the best paths to
all cuts that can still be a predecessor agree on them. So the cuts are those of the whole split at once, whatever `segment_tokens`,
which only says how often that is looked at; memory holds the ids behind the last settled cut.

Defined results: null text counts as empty and yields the end id alone; repeated rows are packed each for itself; an empty
table gives no piece; extra columns are not used. Sequence ids are unique and increase with the split and the order in it.

Ids are those of the tokenizers library for the same vocabulary file. Where the file is a byte-level BPE whose ids are its merge
ranks, tiktoken runs the same merges four to five times as fast, which the tests hold against tokenizers; else tokenizers runs.
"""

from __future__ import annotations

import json
from bisect import bisect_left
from collections import deque
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vecbucket.llm.bpe import safe_pieces
from vecbucket.llm.common import table


@dataclass(frozen=True)
class PackParams:
    window: int = 1024
    end_id: int = 0
    sentence_penalty: int = 4
    inside_penalty: int = 32
    grid: int = 16
    segment_tokens: int = 1 << 20


SCHEMA = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("start", T.LongType(), False),
        T.StructField("length", T.LongType(), False),
        T.StructField("ids", T.BinaryType(), False),
        T.StructField("doc_tokens", T.LongType(), False),
        T.StructField("sequence_id", T.LongType(), False),
        T.StructField("offset", T.LongType(), False),
    ]
)


def default_file() -> str:
    from vecbucket import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_of_char() -> dict[str, int]:
    """The printable stand-ins of byte-level BPE: printable Latin-1 bytes stand for themselves, others are numbered from 256."""
    own = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    rest = [b for b in range(256) if b not in own]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(rest)}


@dataclass
class Encoder:
    encode: Callable[[str], np.ndarray]
    ends_sentence: np.ndarray  # by id: the token ends with a sentence mark or line feed
    starts_gap: np.ndarray  # by id: the token starts with white space


def _marks(tokens: dict[int, bytes]) -> tuple[np.ndarray, np.ndarray]:
    ends, starts = np.zeros(max(tokens) + 1, bool), np.zeros(max(tokens) + 1, bool)
    for i, token in tokens.items():
        ends[i] = token.endswith((b".", b"!", b"?", b"\n", b"\xe3\x80\x82", b"\xe2\x80\xa6"))
        starts[i] = token[:1] in (b" ", b"\n", b"\t", b"\r")
    return ends, starts


@lru_cache(maxsize=2)
def load_encoder(path: str, library: str = "auto") -> Encoder:
    """The ids of tokenizers' encode(text, add_special_tokens=False), once per Python worker."""
    with open(path, encoding="utf-8") as file:
        spec = json.load(file)
    special = {t["content"]: t["id"] for t in spec["added_tokens"]}
    chars, vocab = _byte_of_char(), spec["model"]["vocab"]
    tokens = {i: bytes(chars[c] for c in t) for t, i in vocab.items() if t not in special and all(c in chars for c in t)}
    ends, starts = _marks(tokens | {i: s.encode() for s, i in special.items()})
    merges = ["".join(m) if isinstance(m, list) else m.replace(" ", "") for m in spec["model"]["merges"]]
    pre = spec.get("pre_tokenizer") or {}
    same = (
        spec["model"]["type"] == "BPE"
        and pre.get("type") == "ByteLevel"
        and not pre.get("add_prefix_space")
        and pre.get("use_regex", True)
        and spec.get("normalizer") is None
        and not spec["model"].get("ignore_merges")
        and all(vocab.get(m) == 256 + i for i, m in enumerate(merges))
        and all(not t["lstrip"] and not t["rstrip"] and not t["single_word"] and not t["normalized"] for t in spec["added_tokens"])
    )
    if library == "tokenizers" or library == "auto" and not same:
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        return Encoder(lambda text: np.array(tokenizer.encode(text, add_special_tokens=False).ids, np.uint32), ends, starts)
    from vecbucket import _tokenizer_assets
    import tiktoken

    encoding = tiktoken.Encoding("from_json", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks={t: i for i, t in tokens.items()}, special_tokens=special)

    def encode(text: str) -> np.ndarray:
        if any(s in text for s in special):
            return encoding.encode_to_numpy(text, allowed_special="all")
        parts = [encoding.encode_to_numpy(p, disallowed_special=()) for p in safe_pieces(text)]
        return parts[0] if len(parts) == 1 else np.concatenate(parts)

    return Encoder(encode, ends, starts)


def cut_places(ids: np.ndarray, encoder: Encoder, params: PackParams) -> tuple[np.ndarray, np.ndarray]:
    """Places behind which a document (end id included) may be cut, counted in ids, and each place's penalty."""
    n = len(ids)
    if n <= 1:
        return np.array([n], np.int64), np.zeros(1, np.int64)
    body = ids[:-1]
    at = np.flatnonzero(encoder.ends_sentence[body[:-1]] & encoder.starts_gap[body[1:]]) + 1 if n > 2 else np.zeros(0, np.int64)
    at = np.append(at, n)
    cost = np.full(len(at), params.sentence_penalty, np.int64)
    cost[-1] = 0
    before = np.concatenate([[0], at[:-1]])
    long = np.flatnonzero(at - before > params.window)
    if len(long):
        inner = np.concatenate([np.arange(before[i] + params.grid, at[i], params.grid) for i in long])
        at, cost = np.concatenate([at, inner]), np.concatenate([cost, np.full(len(inner), params.inside_penalty)])
        order = np.argsort(at, kind="stable")
        at, cost = at[order], cost[order]
    return at, cost


def powers(window: int) -> list[int]:
    return [1 << e for e in range(window.bit_length())]


def binary_parts(n: int) -> list[int]:
    """Powers of two that add up to n, the greatest first."""
    return [1 << e for e in range(n.bit_length() - 1, -1, -1) if n >> e & 1]


class Cutter:
    """Best cuts of a stream whose places arrive in order. Costs: window - n for a window of n ids, 0 if n is a power of two, and
    the penalty of the place it ends at. The places that a later window may start from are those of the last `window` ids."""

    def __init__(self, params: PackParams):
        self.params = params
        self.pos, self.best, self.back = [0], [0], [-1]  # of all places behind the last settled cut, that cut itself first
        self.queue: deque[tuple[int, int]] = deque([(0, 0)])  # (best + place, number of the place), values increasing
        self.dropped = 0  # places before self.pos[0]; numbers in the queue and in back count from the stream's first place

    def feed(self, places: np.ndarray, penalties: np.ndarray) -> None:
        window, pos, best, back, queue, dropped = self.params.window, self.pos, self.best, self.back, self.queue, self.dropped
        recent = bisect_left(pos, int(places[0]) - window)
        known = np.concatenate([np.array(pos[recent:], np.int64), places])
        first = dropped + recent
        exempt: list[list[int]] = [[] for _ in range(len(places))]
        for size in powers(window):
            at = np.searchsorted(known, places - size)
            for j in np.flatnonzero(known[np.minimum(at, len(known) - 1)] == places - size).tolist():
                exempt[j].append(first + int(at[j]))
        for p, extra, free in zip(places.tolist(), penalties.tolist(), exempt):
            low = p - window
            while pos[queue[0][1] - dropped] < low:
                queue.popleft()
            value, owner = queue[0]
            value += window - p
            for i in free:
                if best[i - dropped] < value:
                    value, owner = best[i - dropped], i
            value += extra
            back.append(owner)
            best.append(value)
            pos.append(p)
            value += p
            while queue and queue[-1][0] >= value:
                queue.pop()
            queue.append((value, dropped + len(pos) - 1))

    def _path(self, number: int) -> list[int]:
        """Places of the windows up to a place, without the first known one."""
        out, i = [], number - self.dropped
        while i > 0:
            out.append(self.pos[i])
            i = self.back[i] - self.dropped
        return out[::-1]

    def settled(self) -> list[int]:
        """The cuts that all places agree on from which a later window may start; they are forgotten."""
        heap = [-i for i in range(bisect_left(self.pos, self.pos[-1] - self.params.window), len(self.pos))]
        heapify(heap)
        live = set(heap)
        while len(live) > 1:  # the latest place gives way to its predecessor until all have met
            i = heappop(heap)
            live.discard(i)
            owner = -max(0, self.back[-i] - self.dropped)
            if owner not in live:
                live.add(owner)
                heappush(heap, owner)
        keep = -heap[0]
        cuts = self._path(self.dropped + keep)
        self.pos, self.best, self.back = self.pos[keep:], self.best[keep:], self.back[keep:]
        self.dropped += keep
        self.queue = deque((v, i) for v, i in self.queue if i >= self.dropped)
        return cuts

    def finish(self) -> tuple[list[int], list[int]]:
        """The remaining cuts, and the lengths of the pieces of what follows the last one, if cutting that into powers of two is cheaper."""
        end, window = self.pos[-1], self.params.window
        least, owner = self.best[-1], None
        for i in range(bisect_left(self.pos, end - window), len(self.pos) - 1):
            parts = (end - self.pos[i]).bit_count()
            cost = self.best[i] + (parts - 1) * self.params.inside_penalty
            if cost < least:
                least, owner = cost, i
        if owner is None:
            return self._path(self.dropped + len(self.pos) - 1), []
        return self._path(self.dropped + owner), binary_parts(end - self.pos[owner])


def best_cuts(pos: list[int], penalty: list[int], params: PackParams, at_once: int = 0) -> tuple[list[int], list[int]]:
    """Cut places and the lengths of the last pieces, for a whole stream, fed whole or `at_once` places at a time."""
    cutter, cuts = Cutter(params), []
    for i in range(0, len(pos), at_once or max(1, len(pos))):
        stop = i + (at_once or len(pos))
        cutter.feed(np.array(pos[i:stop], np.int64), np.array(penalty[i:stop], np.int64))
        if at_once:
            cuts += cutter.settled()
    rest, tail = cutter.finish()
    return cuts + rest, tail


class _Stream:
    """The documents not yet packed, and their windows in order."""

    def __init__(self, encoder: Encoder, params: PackParams, first_id: int):
        self.encoder, self.params, self.next_id = encoder, params, first_id
        self.docs: deque[tuple[int | None, np.ndarray, int]] = deque()  # doc_id, ids with the end id, its first place in the stream
        self.pos: list[np.ndarray] = []
        self.cost: list[np.ndarray] = []
        self.cutter = Cutter(params)
        self.begin = self.fed = self.end = 0

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        at, cost = cut_places(ids, self.encoder, self.params)
        self.docs.append((doc_id, ids, self.end))
        self.pos.append(at + self.end)
        self.cost.append(cost)
        self.end += len(ids)

    def windows(self, last: bool) -> Iterator[tuple]:
        """Pieces of the windows that are settled; all of them at the stream's end."""
        if self.pos:
            self.cutter.feed(np.concatenate(self.pos), np.concatenate(self.cost))
            self.pos, self.cost, self.fed = [], [], self.end
        if not last:
            for stop in self.cutter.settled():
                yield from self.pieces(stop)
        elif self.end > self.begin:
            cuts, tail = self.cutter.finish()
            for stop in cuts:
                yield from self.pieces(stop)
            for size in tail:
                yield from self.pieces(self.begin + size)

    def pieces(self, stop: int) -> Iterator[tuple]:
        offset = 0
        while self.begin < stop:
            doc_id, ids, first = self.docs[0]
            until = min(stop, first + len(ids))
            part = ids[self.begin - first : until - first]
            yield doc_id, self.begin - first, len(part), part.astype("<u4").tobytes(), len(ids), self.next_id, offset
            offset += len(part)
            self.begin = until
            if until == first + len(ids):
                self.docs.popleft()
        self.next_id += 1


def pack(df: DataFrame, doc_id: str = "doc_id", text: str = "text", tokenizer_file: str | None = None, params: PackParams = PackParams()) -> DataFrame:
    """Pieces of documents: doc_id, start, length, ids, doc_tokens, sequence_id, offset."""
    path = tokenizer_file or default_file()

    def run(batches):
        encoder = load_encoder(path)
        end = np.array([params.end_id], np.uint32)
        stream = _Stream(encoder, params, TaskContext.get().partitionId() << 33)

        def flush(pieces):
            rows = list(pieces)
            if rows:
                arrays = [pa.array(column, field) for column, field in zip(zip(*rows), (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64()))]
                yield pa.RecordBatch.from_arrays(arrays, names=SCHEMA.names)

        for batch in batches:
            for key, value in zip(batch.column(0), batch.column(1)):
                body = value.as_py()
                stream.add(key.as_py(), np.concatenate([encoder.encode(body).astype(np.uint32), end]) if body else end)
                if stream.end - stream.fed >= params.segment_tokens:
                    yield from flush(stream.windows(last=False))
        yield from flush(stream.windows(last=True))

    return df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, SCHEMA)


def digests(pieces: DataFrame) -> DataFrame:
    """The pieces with their ids as a checksum."""
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(pack(table(spark, sf_dir, "documents")))
