"""Substring de-duplication on a log-structured fingerprint index.

A window is `width` consecutive words of one document. Its fingerprint is the least hash among its `shingle`-word shingles, so
equal windows have equal fingerprints wherever they stand. Consecutive windows with one fingerprint form a block, known by
(fingerprint, BLAKE2 digest of the block's words). About one block starts every fifteen words, which keeps the index small.

`FingerprintIndex` holds the blocks of all documents seen so far in immutable runs, each sorted by fingerprint, under a manifest:
one row a block, with the number of its places and one of them. `absorb` merge-joins the blocks of a new batch with the runs:

1. a block that has two places, both in the batch or one in history, is repeated as a whole: all its windows are marked;
2. where a batch brings a new block for a fingerprint that other blocks have too, one place of each such block, historical ones
   included, is a candidate: some of its windows may be repeated.

Then the batch's blocks become one more run; before a batch, runs are compacted into one if there are `max_runs` of them. `verify`
reads the candidates' words from the texts and marks the windows whose words, by 128-bit BLAKE2 digests, two of them share. Marks
name places in the batch and in history, so texts that were cleaned before can be cleaned again. Repeats inside one block show up
when the document itself is cleaned, where words are compared as they are.

Every word covered by a marked window is removed, in all copies. Nothing is capped: a frequent passage is one index entry with
a large count, and rows of a frequent fingerprint meet only in joins that Spark may split and in sums made before the shuffle.
Texts are named by 128 bits of their hash, so copies of a text are one name with one set of marks.

Defined results: null text has no words; texts shorter than a window lose nothing; repeated rows are copies of each other; rows
may share a doc_id or have none; an empty table gives an empty result; extra columns are passed through, whatever their names, but
for the three added ones, which replace columns of their names.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vecbucket.llm.common import drop_paths, free_names, fresh_path, materialise, materialise_at, split_join, table


@dataclass(frozen=True)
class WindowParams:
    width: int = 35
    shingle: int = 8
    max_runs: int = 2
    batches: int = 3


# Odd multipliers of the mixing and rolling hashes.
_GOLD, _MIX1, _MIX2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_BASE = 0xD6E8FEB86659FD93
_BASE_INVERSE = pow(_BASE, -1, 1 << 64)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _MIX1
    x = (x ^ (x >> np.uint64(27))) * _MIX2
    return x ^ (x >> np.uint64(31))


def split_words(text: str | None) -> list[bytes]:
    """Words in UTF-8: bytes.split() cuts at exactly the six ASCII gap characters."""
    return text.encode("utf-8", "surrogatepass").split() if text else []


def hash_words(words: list[bytes]) -> np.ndarray:
    digest = xxhash.xxh3_64_intdigest
    return np.fromiter((digest(w) for w in words), np.uint64, len(words))


class _Rolling:
    """Hashes of any run of words, by prefix sums of a polynomial modulo 2^64."""

    def __init__(self, hashes: np.ndarray):
        n = len(hashes)
        steps = np.full(n + 1, _BASE, np.uint64)
        steps[0] = 1
        back = np.full(n + 1, _BASE_INVERSE, np.uint64)
        back[0] = 1
        self.back = np.multiply.accumulate(back)
        self.sums = np.concatenate([np.zeros(1, np.uint64), np.add.accumulate(hashes * np.multiply.accumulate(steps)[:n])])

    def spans(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return _mix((self.sums[stop] - self.sums[start]) * self.back[start] + (stop - start).astype(np.uint64) * _GOLD)


def window_hashes(hashes: np.ndarray, width: int) -> np.ndarray:
    m = len(hashes) - width + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    at = np.arange(m)
    return _Rolling(hashes).spans(at, at + width)


def _sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    out, have = x, 1
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[: len(out) - step], out[step:])
        have += step
    return out


class _Spans:
    """The bytes of any run of a text's words, joined by one space."""

    def __init__(self, words: list[bytes]):
        self.joined = b" ".join(words)
        self.at = np.concatenate([[0], np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)])

    def slices(self, start: np.ndarray, stop: np.ndarray) -> list[bytes]:
        joined = self.joined
        return [joined[a:b] for a, b in zip(self.at[start].tolist(), (self.at[stop] - 1).tolist())]

    def digests(self, start: np.ndarray, stop: np.ndarray, size: int) -> np.ndarray:
        """One row of size / 8 longs a run of words."""
        found = b"".join(blake2b(x, digest_size=size).digest() for x in self.slices(start, stop))
        return np.frombuffer(found, np.int64).reshape(-1, size // 8)


def blocks(words: list[bytes], params: WindowParams) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Fingerprint, digest of the words, first and last window of every block of a document."""
    m = len(words) - params.width + 1
    if m <= 0:
        none = np.zeros(0, np.int64)
        return none, none, none, none
    rolling = _Rolling(hash_words(words))
    at = np.arange(len(words) - params.shingle + 1)
    prints = _sliding_min(rolling.spans(at, at + params.shingle), params.width - params.shingle + 1)
    first = np.flatnonzero(np.concatenate([[True], prints[1:] != prints[:-1]]))
    last = np.concatenate([first[1:] - 1, [m - 1]])
    return prints[first].view(np.int64), _Spans(words).digests(first, last + params.width, 8)[:, 0], first, last


def _fields(text: str) -> T.StructType:
    kinds = {"long": T.LongType(), "int": T.IntegerType(), "boolean": T.BooleanType()}
    return T.StructType([T.StructField(n, kinds[k]) for n, k in (f.split() for f in text.split(", "))])


#: A place is a run of windows, a to b, of the text named t1, t2.
_PLACE = "t1 long, t2 long, a int, b int"
_ROWS = _fields(f"fp long, block long, {_PLACE}")
_ENTRIES = _fields(f"fp long, block long, n long, {_PLACE}")
_WINDOWS = _fields("w1 long, w2 long, t1 long, t2 long, s int, single boolean")
_AT = ("t1", "t2", "a", "b")


def text_names(text: Column) -> tuple[Column, Column]:
    """128 bits that name a text, in two longs."""
    return F.xxhash64(F.lit(1), text), F.xxhash64(F.lit(2), text)


def block_places(docs: DataFrame, text: str, params: WindowParams) -> DataFrame:
    """fp, block and place of every block of every row's text."""

    def run(batches):
        for batch in batches:
            parts = [blocks(split_words(t.as_py()), params) for t in batch.column(0)]
            sizes = [len(p[0]) for p in parts]
            if sum(sizes):
                fp, block, a, b = (np.concatenate([p[i] for p in parts]) for i in range(4))
                t1, t2 = (np.repeat(batch.column(i).to_numpy(), sizes) for i in (1, 2))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (fp, block, t1, t2, a.astype(np.int32), b.astype(np.int32))], names=_ROWS.names)

    t1, t2 = text_names(F.col(text))
    return docs.select(F.col(text).alias("text"), t1.alias("t1"), t2.alias("t2")).mapInArrow(run, _ROWS)


class FingerprintIndex:
    """Runs of (fp, block, n, one place), immutable and sorted by fp, under `root`; the newest manifest names the live ones.

    Writers claim the next manifest's number before they publish it, so of two that work at once one fails and no run is lost. A
    writer that dies leaves its claim; `release` takes it back. Runs stay until two newer manifests do without them, for readers.
    """

    def __init__(self, spark: SparkSession, root: str, params: WindowParams = WindowParams()):
        self.spark, self.root, self.params = spark, root.rstrip("/"), params

    def _path(self, name: str = ""):
        return self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}" if name else self.root)

    def _fs(self):
        return self._path().getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def _numbers(self, kind: str) -> list[int]:
        fs = self._fs()
        names = [s.getPath().getName() for s in fs.listStatus(self._path())] if fs.exists(self._path()) else []
        return sorted(int(n.split("-")[1]) for n in names if n.startswith(f"{kind}-"))

    def _named(self, manifest: int) -> list[str]:
        return [r.value for r in self.spark.read.text(f"{self.root}/manifest-{manifest:08d}").collect() if r.value]

    def version(self) -> int:
        return (self._numbers("manifest") or [0])[-1]

    def runs(self) -> list[str]:
        return self._named(self.version()) if self.version() else []

    def _publish(self, base: int, runs: list[str]) -> None:
        """A new manifest beside the old one: readers see either the old set of runs or the new one, whatever fails."""
        fs, name = self._fs(), f"{base + 1:08d}"
        if not fs.createNewFile(self._path(f"claim-{name}")):
            raise RuntimeError(f"another writer works on {self.root}, or died there: see release()")
        draft = self._path(f"draft-{name}")
        out = fs.create(draft, True)
        out.write(bytearray("\n".join(runs).encode()))
        out.close()
        if not fs.rename(draft, self._path(f"manifest-{name}")):
            raise RuntimeError(f"manifest {name} could not be published")

    def release(self) -> None:
        """Take back the claim of a writer that is known to be dead."""
        for number in self._numbers("claim"):
            if number > self.version():
                self._fs().delete(self._path(f"claim-{number:08d}"), False)

    def _write_run(self, entries: DataFrame) -> str:
        path = fresh_path(self.spark, "run").rpartition("/")[2]
        materialise_at(entries.select(_ENTRIES.names).sortWithinPartitions("fp", "block"), f"{self.root}/{path}")
        return path

    def entries(self, runs: list[str] | None = None) -> DataFrame:
        """The merged index: one row a block, counts summed over the runs, with the least of the places they name."""
        found = self.runs() if runs is None else runs
        if not found:
            return self.spark.createDataFrame([], _ENTRIES)
        stored = self.spark.read.schema(_ENTRIES).parquet(*[f"{self.root}/{r}" for r in found])
        if len(found) == 1:
            return stored
        merged = stored.groupBy("fp", "block").agg(F.sum("n").alias("n"), F.min(F.struct(*_AT)).alias("one"))
        return merged.select("fp", "block", "n", *[f"one.{c}" for c in _AT])

    def absorb(self, docs: DataFrame, text: str = "text") -> tuple[DataFrame, DataFrame]:
        """Merge-join a batch with the runs and add it to them. Returns, written: the places repeated as a whole, and the candidates
        (place, fp, single: whether it is its block's only place so far), both of the batch and of history."""
        if len(self.runs()) >= self.params.max_runs:
            self.compact()
        spark, base, runs = self.spark, self.version(), self.runs()
        history, path = self.entries(runs), fresh_path(spark, "absorb")
        kept = iter(f"{path}-{i}" for i in range(9))
        every = materialise_at(block_places(docs, text, self.params), next(kept))
        known = history.groupBy("fp").agg(F.lit(True).alias("old")).hint("merge")
        counted = every.groupBy("fp").agg(F.count("*").alias("n")).join(known, "fp", "left")
        shared = materialise_at(counted.where("n > 1 OR old").select("fp", "old"), next(kept))
        # a fingerprint seen once, here and ever, goes to the run as it is; all else is about the others
        places = materialise_at(split_join(every, shared.select("fp", F.lit(True).alias("again")), ["fp"], "left"), next(kept))
        again = places.where("again")
        found = again.groupBy("fp", "block").agg(F.count("*").alias("n"), F.min(F.struct(*_AT)).alias("one"))
        found = materialise_at(found.select("fp", "block", "n", *[f"one.{c}" for c in _AT]), next(kept))
        run = self._write_run(places.where("again IS NULL").withColumn("n", F.lit(1).cast("long")).select(_ENTRIES.names).unionAll(found))
        before = materialise_at(split_join(history, shared.where("old").select("fp"), ["fp"]), next(kept))
        old = before.select("fp", "block", F.col("n").alias("n_old"), F.struct(*_AT).alias("old"))
        met = materialise_at(found.join(old.hint("merge"), ["fp", "block"], "left"), next(kept))
        twice = met.where("n > 1 OR n_old IS NOT NULL").select("fp", "block")
        whole = split_join(again, twice, ["fp", "block"]).select(*_AT).unionAll(met.where("n_old = 1").select(*[f"old.{c}" for c in _AT]))
        fresh = met.where("n_old IS NULL")
        kinds = fresh.groupBy("fp").agg(F.count("*").alias("k")).join(before.groupBy("fp").agg(F.count("*").alias("k_old")), "fp", "left")
        many = kinds.where("k + coalesce(k_old, 0) > 1").select("fp")
        asked = [split_join(x, many, ["fp"]).select(*_AT, "fp", (F.col("n") == 1).alias("single")) for x in (fresh, before)]
        out = materialise(whole.distinct(), "whole"), materialise(asked[0].unionAll(asked[1]), "asked")
        self._publish(base, [*runs, run])
        drop_paths(spark, [f"{path}-{i}" for i in range(6)])
        return out

    def compact(self) -> None:
        """Merge all runs into one. The old ones stay for those who read by the manifest before."""
        base, old = self.version(), self.runs()
        if len(old) > 1:
            self._publish(base, [self._write_run(self.entries(old))])
            self.vacuum()

    def vacuum(self, keep: int = 2) -> None:
        """Drop the runs that none of the newest manifests names, and older manifests."""
        numbers = self._numbers("manifest")
        live = {r for n in numbers[-keep:] for r in self._named(n)}
        dead = {r for n in numbers[:-keep] for r in self._named(n)} - live
        drop_paths(self.spark, [f"{self.root}/{r}" for r in dead] + [f"{self.root}/{kind}-{n:08d}" for n in numbers[:-keep] for kind in ("manifest", "claim")])


def _named_rows(docs: DataFrame, text: str) -> tuple[DataFrame, list[str]]:
    """The rows with the names of their texts, under column names of their own."""
    names = free_names(docs, "t1", "t2", "marks")
    t1, t2 = text_names(F.col(text))
    return docs.withColumns({names[0]: t1, names[1]: t2}), names


def verify(docs: DataFrame, asked: DataFrame, text: str = "text", params: WindowParams = WindowParams()) -> DataFrame:
    """The windows (t1, t2, a, b = a) of candidate places whose words another candidate place has too. `docs` must hold all texts that are named.

    All columns go into the join, though only the text is used: the documents' exchange then equals that of `clean`.
    """
    named, (n1, n2, held) = _named_rows(docs, text)
    once = asked.groupBy(*_AT, "fp").agg(F.max("single").alias("single"))
    text_at, n = docs.columns.index(text), len(docs.columns)
    requests = once.groupBy(F.col("t1").alias(n1), F.col("t2").alias(n2)).agg(F.collect_list(F.struct("a", "b", "single")).alias(held))

    def run(batches):
        for batch in batches:
            out: list[list[np.ndarray]] = [[] for _ in _WINDOWS]
            for t, t1, t2, request in zip(*(batch.column(i) for i in (text_at, n, n + 1, n + 2))):
                request = request.as_py()
                if not request:
                    continue
                sizes = np.array([r["b"] - r["a"] + 1 for r in request])
                at = np.concatenate([np.arange(r["a"], r["b"] + 1) for r in request])
                digest = _Spans(split_words(t.as_py())).digests(at, at + params.width, 16)
                values = digest[:, 0], digest[:, 1], np.full(len(at), t1.as_py()), np.full(len(at), t2.as_py()), at.astype(np.int32), np.repeat([r["single"] for r in request], sizes)
                for column, value in zip(out, values):
                    column.append(value)
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], names=_WINDOWS.names)

    joined = split_join(named, requests, [n1, n2], "left")
    windows = joined.select(*docs.columns, n1, n2, held).mapInArrow(run, _WINDOWS)
    twice = windows.groupBy("w1", "w2").agg(F.count("*").alias("n")).where("n > 1").select("w1", "w2")
    found = split_join(windows.where("single"), twice, ["w1", "w2"])
    return found.select("t1", "t2", F.col("s").alias("a"), F.col("s").alias("b")).distinct()


def covered_words(n_words: int, starts: np.ndarray, width: int) -> np.ndarray:
    """Mask of the words that lie in a window starting at one of `starts`."""
    change = np.zeros(n_words + 1, np.int64)
    np.add.at(change, starts, 1)
    np.add.at(change, starts + width, -1)
    return np.cumsum(change[:n_words]) > 0


def _own_repeats(words: list[bytes], mark: np.ndarray, width: int) -> None:
    """Mark the windows of a text that it has twice. Hashes find them, their words decide."""
    _, where, times = np.unique(window_hashes(hash_words(words), width), return_inverse=True, return_counts=True)
    maybe = np.flatnonzero((times[where] > 1) & ~mark)
    if len(maybe):
        every = np.flatnonzero(times[where] > 1)
        texts = _Spans(words).slices(every, every + width)
        seen = Counter(texts)
        mark[every[[seen[x] > 1 for x in texts]]] = True


def clean(docs: DataFrame, marks: DataFrame, text: str = "text", params: WindowParams = WindowParams(), added: tuple[str, str, str] = ("n_words", "n_removed", "kept_words")) -> DataFrame:
    """Remove the words of marked windows, and of windows that a text has twice. Adds the number of words, that of removed ones, and the
    kept words joined by one space. marks: places, as `FingerprintIndex.absorb` and `verify` give them."""
    docs = docs.select([c for c in docs.columns if c == text or c not in added])
    named, (n1, n2, held) = _named_rows(docs, text)
    by_text = marks.select(*_AT).distinct().groupBy(F.col("t1").alias(n1), F.col("t2").alias(n2)).agg(F.collect_list(F.struct("a", "b")).alias(held))
    base = split_join(named, by_text, [n1, n2], "left").select(*docs.columns, held)
    schema = T.StructType([*docs.schema.fields, *(T.StructField(c, k, False) for c, k in zip(added, (T.LongType(), T.LongType(), T.StringType())))])
    text_at, n, width = docs.columns.index(text), len(docs.columns), params.width

    def run(batches):
        for batch in batches:
            counts, removed, kept = [], [], []
            for t, places in zip(batch.column(text_at), batch.column(n)):
                words = split_words(t.as_py())
                counts.append(len(words))
                m, gone = len(words) - width + 1, 0
                if m > 0:
                    mark = np.zeros(m, bool)
                    if places.is_valid:
                        ends = places.values
                        change = np.zeros(m + 1, np.int64)
                        np.add.at(change, ends.field("a").to_numpy(), 1)
                        np.add.at(change, ends.field("b").to_numpy() + 1, -1)
                        mark = np.cumsum(change[:m]) > 0
                    if not mark.all():
                        _own_repeats(words, mark, width)
                    if mark.any():
                        stay = ~covered_words(len(words), np.flatnonzero(mark), width)
                        gone = len(words) - int(stay.sum())
                        words = [words[i] for i in np.flatnonzero(stay).tolist()]
                removed.append(gone)
                kept.append(b" ".join(words))
            arrays = [*batch.columns[:n], pa.array(counts, pa.int64()), pa.array(removed, pa.int64()), pa.array(kept, pa.binary()).cast(pa.string())]
            yield pa.RecordBatch.from_arrays(arrays, names=schema.names)

    return base.mapInArrow(run, schema)


def remove_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", params: WindowParams = WindowParams(), added: tuple[str, str, str] = ("n_words", "n_removed", "kept_words")) -> DataFrame:
    """All documents, cleaned: the table goes through an index of its own in shared scratch storage, batch by batch; the candidates of
    all batches are verified in one pass over the texts."""
    spark = docs.sparkSession
    index = FingerprintIndex(spark, fresh_path(spark, "fingerprints"), params)
    whole = asked = None
    for i in range(params.batches):
        mine = docs.select(text, doc_id).where(F.pmod(F.hash(doc_id), F.lit(params.batches)) == i).select(text)
        found = index.absorb(mine, text)
        whole, asked = (found if whole is None else (whole.unionAll(found[0]), asked.unionAll(found[1])))
    drop_paths(spark, [index.root])
    return clean(docs, whole.unionAll(verify(docs, asked, text, params)), text, params, added)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with repeated passages removed; a text that loses nothing keeps its white space."""
    names = tuple(free_names(docs, "n_words", "n_removed", "kept_words"))
    out = remove_repeats(docs, added=names)
    out = out.withColumn("text", F.when(F.col(names[1]) > 0, F.col(names[2])).otherwise(F.col("text")))
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept_words", 256).alias("kept_sha256"))


ORACLE = r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents
), g AS (
  SELECT r, unnest(range(1, len(ws) - 33)) AS i, ws FROM d WHERE len(ws) >= 35
), h AS (
  SELECT r, i, md5(array_to_string(ws[i:i + 34], ' ')) AS s FROM g
), c AS (
  SELECT r, i FROM h JOIN (SELECT s FROM h GROUP BY s HAVING count(*) > 1) USING (s)
), p AS (
  SELECT DISTINCT r, i + k AS w FROM c, range(0, 35) AS q(k)
), x AS (
  SELECT r, list(w) AS gone FROM p GROUP BY r
), u AS (
  SELECT r, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS i FROM d
), k AS (
  SELECT r, string_agg(word, ' ' ORDER BY i) AS kept FROM u ANTI JOIN p ON u.r = p.r AND u.i = p.w GROUP BY r
)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(len(gone), 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN x USING (r) LEFT JOIN k USING (r)
"""
