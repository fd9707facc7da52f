"""Helpers that the operators share: shared folder, table reads, piecewise tokenizing."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
from collections.abc import Iterable
from itertools import chain

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# ASCII white space and the Unicode White_Space set.
ASCII_SPACE = " \t\n\x0b\x0c\r"
UNICODE_SPACE = "\t\n\x0b\x0c\r \x85\xa0  -     　"

LEARN_MOD = 5  # rows with crc32(doc_id) mod 5 = 0 are held out of every fit


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """A folder that driver and executors share: ``spark.checkpoint.dir``, else a local one.

    Only where the setting is missing (tests, a single machine) a folder under the
    local temporary directory takes its place.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if base:
        return base.rstrip("/")
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="rangesieve-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def materialize(df: DataFrame, name: str, **options: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back: a cut of the lineage
    that survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def held_out(doc_id: str = "doc_id"):
    """True where crc32 of the id's decimal text is divisible by LEARN_MOD; null ids count as learned."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % LEARN_MOD == 0, F.lit(False))


def once(value):
    """``value``, but never copied by the optimizer into filters or lambdas above it.

    The condition always holds; as it depends on the task, the column counts as not
    deterministic, and so is computed where it stands, one time a row.
    """
    return F.when(F.spark_partition_id() >= 0, value)


# --------------------------------------------------------------- tokenizing by pieces

_SPLIT_BYTE = re.compile(f" ?[^{UNICODE_SPACE}]+|[{UNICODE_SPACE}]+(?![^{UNICODE_SPACE}])|[{UNICODE_SPACE}]+")
_SPLIT_WORD = re.compile(f"[^{UNICODE_SPACE}]+")
_SEPARATORS = re.compile("[\x1c-\x1f]")


def _split_words(text: str) -> list[str]:
    return _SPLIT_WORD.findall(text) if _SEPARATORS.search(text) else text.split()


class _Index(dict):
    """piece -> row of the code table; a new piece gets the next row and waits in ``new``."""

    def __init__(self) -> None:
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, piece: str) -> int:
        self[piece] = at = len(self)
        self.new.append(piece)
        return at


class PieceTable:
    """Codes of texts by their pieces, those of each distinct piece computed once.

    ``split`` gives a text's pieces, ``codes`` the codes of many pieces end to end and how
    many each has. When the table holds ``most`` pieces, only those met more than once stay,
    half of ``most`` at the most: that bounds the memory and keeps the frequent ones.
    """

    def __init__(self, split, codes, most: int) -> None:
        self.split, self._codes, self.most = split, codes, most
        self._clear()

    def _clear(self) -> None:
        self.index = _Index()
        self.first, self.size = np.zeros(1024, np.int64), np.zeros(1024, np.int64)
        self.codes, self.used = np.zeros(4096, np.uint32), 0
        self.met = np.zeros(1024, np.int64)

    def _evict(self) -> None:
        met = self.met[: len(self.index)]
        often = np.flatnonzero(met > 1)
        if len(often) > self.most // 2:
            often = np.sort(often[np.argsort(-met[often], kind="stable")[: self.most // 2]])
        names, was = list(self.index), (self.first[often], self.size[often], self.codes, met[often])
        self._clear()
        first, size, codes, met = was
        self.index.update((names[i], k) for k, i in enumerate(often.tolist()))
        stops = np.cumsum(size)
        self.used = int(stops[-1]) if len(stops) else 0
        self.codes = codes[np.repeat(first - (stops - size), size) + np.arange(self.used)]
        self.first, self.size, self.met = stops - size, size, met // 2

    @staticmethod
    def _room(a: np.ndarray, n: int) -> np.ndarray:
        return a if n <= len(a) else np.concatenate([a, np.zeros(max(n - len(a), len(a)), a.dtype)])

    def _learn(self) -> None:
        new, self.index.new = self.index.new, []
        at = len(self.index) - len(new)
        for k in range(0, len(new), 20_000):
            part = new[k : k + 20_000]
            ids, sizes = self._codes(part)
            self.first, self.size = self._room(self.first, at + len(part)), self._room(self.size, at + len(part))
            self.codes = self._room(self.codes, self.used + len(ids))
            self.size[at : at + len(part)] = sizes
            self.first[at : at + len(part)] = self.used + np.cumsum(sizes) - sizes
            self.codes[self.used : self.used + len(ids)] = ids
            at, self.used = at + len(part), self.used + len(ids)

    def gather(self, texts: list[str]) -> Iterable[np.ndarray]:
        """The codes of each text."""
        for part in _batches(texts, 500_000):
            if len(self.index) > self.most or self.used > 8 * self.most:
                self._evict()
            pieces = [self.split(t) for t in part]
            counts = np.fromiter(map(len, pieces), np.int64, len(pieces))
            rows = np.fromiter(map(self.index.__getitem__, chain.from_iterable(pieces)), np.int64, int(counts.sum()))
            del pieces
            if self.index.new:
                self._learn()
            self.met = self._room(self.met, len(self.index))
            seen = np.bincount(rows, minlength=1)
            self.met[: len(seen)] += seen
            sizes = self.size[rows]
            stops = np.cumsum(sizes)
            ids = self.codes[np.repeat(self.first[rows] - (stops - sizes), sizes) + np.arange(stops[-1] if len(stops) else 0)]
            bounds = np.concatenate([[0], stops])[np.concatenate([[0], np.cumsum(counts)])]
            for a, b in zip(bounds[:-1], bounds[1:], strict=True):
                yield ids[a:b]


class PieceEncoder(PieceTable):
    """Encodes whole texts with a public tokenizer.

    Both tokenizers cut texts at white space before any merge, so a text's ids are the
    ids of its pieces in order (tests hold this against encoding of whole texts).
    """

    def __init__(self, path: str, words: bool, most: int = 1_000_000) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        self.batch = getattr(self.model, "encode_batch_fast", self.model.encode_batch)
        special = {i: t.content for i, t in self.model.get_added_tokens_decoder().items() if t.special and not t.normalized}
        self.mark_id, self.mark = next(iter(special.items()), (None, ""))
        self.marks = [t.content for t in self.model.get_added_tokens_decoder().values()]
        super().__init__(_split_words if words else _SPLIT_BYTE.findall, self._ids, most)

    def _ids(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the pieces, end to end, and how many each has.

        Many pieces go through the tokenizer in one call, a special token between them; the
        tokenizer cuts texts at it before all else. Pieces that might hold one go alone.
        """
        if not self.mark or any(self.mark[:2] in p for p in pieces):
            each = [e.ids for e in self.batch(pieces, add_special_tokens=False)]
            sizes = np.fromiter(map(len, each), np.int64, len(each))
            return np.fromiter(chain.from_iterable(each), np.uint32, int(sizes.sum())), sizes
        joined = [e.ids for e in self.batch([self.mark.join(pieces[k : k + 200]) + self.mark for k in range(0, len(pieces), 200)], add_special_tokens=False)]
        ids = np.fromiter(chain.from_iterable(joined), np.uint32, sum(map(len, joined)))
        stops = np.flatnonzero(ids == self.mark_id)
        return ids[ids != self.mark_id], np.diff(np.concatenate([[-1], stops])) - 1

    def encode(self, texts: list[str], end: int) -> Iterable[np.ndarray]:
        """The ids of each text, the id ``end`` behind them. Texts that spell out a special token,
        which cuts white space differently, are encoded whole."""
        whole = {k: t for k, t in enumerate(texts) if any(m in t for m in self.marks)}
        for k, ids in enumerate(self.gather(["" if k in whole else t for k, t in enumerate(texts)])):
            if k in whole:
                ids = np.array(self.model.encode(whole[k], add_special_tokens=False).ids, np.uint32)
            out = np.empty(len(ids) + 1, np.uint32)
            out[:-1], out[-1] = ids, end
            yield out


def _batches(texts: list[str], chars: int) -> Iterable[list[str]]:
    part, n = [], 0
    for t in texts:
        part.append(t)
        n += len(t)
        if n >= chars:
            yield part
            part, n = [], 0
    if part:
        yield part


_HELD: dict[tuple, object] = {}


def held(key: tuple, make):
    """What ``make`` gives, kept in this Python worker until another key asks: tasks of one
    operator share it, and operators that follow each other do not add up."""
    if key not in _HELD:
        _HELD.clear()
        _HELD[key] = make()
    return _HELD[key]


def trim() -> None:
    """Let go of what another operator's tasks have left, and give freed memory back to the system:
    Python workers outlive tasks and stages."""
    import ctypes
    import gc

    _HELD.clear()
    gc.collect()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass


def encoder(path: str, words: bool, most: int = 1_000_000) -> PieceEncoder:
    return held(("tokens", path, words, most), lambda: PieceEncoder(path, words, most))


def tokenizer_path(name: str) -> str:
    from rangesieve import _tokenizer_assets

    return _tokenizer_assets.path(name)
