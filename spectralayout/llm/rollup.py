"""Token counts as delta-maintained rollups.

A batch holds signed changes: inserts (+), deletes (-) and revised counts (the
difference). Its changes are summed by source, language and tokenizer version
and written as a folder of signed totals of its own; the batch is committed by
one marker file, named by a hash of the batch id and moved into place by a
rename that fails where the marker exists. So a batch is either there or not,
two writers of one id cannot both commit, and what an interrupted writer left is
never read. Reading adds the folders that markers name.

Compaction writes the totals of all committed batches as one folder and then a
snapshot, a table of the markers that it took in; readers take the newest
snapshot and the batches that it does not list. Markers stay, as the record of
all ids ever committed, so any number of batches can be folded and a replay is
still found. Folders that a snapshot took in are removed after it; a reader that
planned before that and runs after it fails and must read again.

Defined results: null and empty texts have no tokens but count as documents;
null source or language are groups of their own; a delete of an earlier insert
cancels it; groups whose documents and tokens are both zero are not shown;
repeated rows are documents of their own; an empty batch commits nothing but its
id; any text is a batch id; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import json
import uuid
from pathlib import Path

import pyarrow as pa
from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .textkernel import SPACED, bounded_batches, count_words, slices, utf8

#: Where the public vocabularies lie on every machine; a parameter everywhere.
TOKENIZERS = "/opt/tokenizers"
VERSIONS = ("words-1", "bytebpe50k-1")
_SCHEMA = "source string, lang string, tokenizer string, docs long, tokens long"


def _encoder(folder: str):
    from spectralayout import _tokenizer_assets
    import tiktoken

    pairs = (line.split() for line in (Path(folder) / "byte_bpe_50k.tiktoken").open("rb"))
    ranks = {base64.b64decode(a): int(b) for a, b in pairs}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


#: Characters of one text that are tokenised at once; longer texts are cut at white space, where the pattern always breaks.
PIECE = 100_000


def _pieces(text: str):
    at = 0
    while len(text) - at > PIECE:
        cut = at + PIECE
        while cut < len(text) and not (text[cut] == " " and text[cut - 1].isalnum()):
            cut += 1
        yield text[at:cut]
        at = cut
    yield text[at:]


def _counted(versions: tuple[str, ...], folder: str):
    def run(batches):
        encoder = _encoder(folder) if "bytebpe50k-1" in versions else None
        for batch in batches:
            for part in slices(batch, "text"):
                cols = [part.column(part.schema.get_field_index(c)) for c in ("source", "lang", "sign")]
                for v in versions:
                    if v == "words-1":
                        n = count_words(*utf8(part.column(part.schema.get_field_index("text"))), SPACED)
                    else:
                        n = [_tokens(t, encoder) for t in part.column(part.schema.get_field_index("text")).to_pylist()]
                    yield pa.RecordBatch.from_arrays([cols[0], cols[1], pa.array([v] * part.num_rows), cols[2], pa.array(n, pa.int64())], names=["source", "lang", "tokenizer", "sign", "n"])

    return run


def _tokens(text: str | None, encoder) -> int:
    return sum(len(encoder.encode_ordinary(p)) for p in _pieces(text)) if text else 0


def signed_totals(changes: DataFrame, versions: tuple[str, ...] = VERSIONS, folder: str = TOKENIZERS) -> DataFrame:
    """Totals of a batch of changes: columns source, lang, text, sign (+1 or -1; a revision is a -1 and a +1 row)."""
    base = changes.select(F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"), F.col("sign").cast("long").alias("sign"))
    bounded_batches(changes.sparkSession)
    counted = base.mapInArrow(_counted(versions, folder), "source string, lang string, tokenizer string, sign long, n long")
    return counted.groupBy("source", "lang", "tokenizer").agg(F.sum("sign").alias("docs"), F.sum(F.col("sign") * F.col("n")).alias("tokens"))


class TokenRollup:
    """The committed totals under ``root``, a folder that driver and executors share."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self._fs_package = spark.sparkContext._jvm.org.apache.hadoop.fs
        conf = spark.sparkContext._jsc.hadoopConfiguration()
        self._fs = self._path("").getFileSystem(conf)
        self._context = self._fs_package.FileContext.getFileContext(self._fs.getUri(), conf)

    def _path(self, name: str):
        return self._fs_package.Path(f"{self.root}/{name}" if name else self.root)

    def _names(self, folder: str) -> list[str]:
        if not self._fs.exists(self._path(folder)):
            return []
        return sorted(s.getPath().getName() for s in self._fs.listStatus(self._path(folder)))

    def _publish(self, name: str, content: dict) -> bool:
        """Write a small file whole and move it to ``name``; False if that is taken."""
        waiting = f"waiting/{uuid.uuid4().hex}"
        for folder in ("waiting", name.partition("/")[0]):
            self._fs.mkdirs(self._path(folder))
        out = self._fs.create(self._path(waiting), False)
        out.write(bytearray(json.dumps(content).encode()))
        out.close()
        none = self.spark.sparkContext._gateway.new_array(getattr(self._fs_package, "Options$Rename"), 0)
        try:
            self._context.rename(self._path(waiting), self._path(name), none)
        except Py4JJavaError as e:
            self._fs.delete(self._path(waiting), False)
            if "FileAlreadyExistsException" in e.java_exception.getClass().getName():
                return False
            raise
        return True

    @staticmethod
    def _marker(batch: str) -> str:
        return f"batches/{hashlib.sha256(batch.encode()).hexdigest()}.json"

    def committed(self, batch: str) -> bool:
        return self._fs.exists(self._path(self._marker(batch)))

    def commit(self, batch: str, totals: DataFrame) -> bool:
        """Commit signed totals under a batch id; False if that id was committed before, by whomever."""
        if self.committed(batch):
            return False
        data = uuid.uuid4().hex
        totals.select("source", "lang", "tokenizer", "docs", "tokens").write.parquet(f"{self.root}/data/{data}")
        done = self._publish(self._marker(batch), {"batch": batch, "data": data})
        if not done:
            self._fs.delete(self._path(f"data/{data}"), True)
        return done

    def _state(self) -> tuple[int, str | None, list[str]]:
        """(snapshots so far, the newest one's data, data folders of the batches that it does not list)."""
        shots = [int(n.partition(".")[0]) for n in self._names("snapshots")]
        last, data, folded = max(shots, default=0), None, None
        if last:
            row = self.spark.read.schema("data string, folded string").json(f"{self.root}/snapshots/{last:012d}.json").first()
            data, folded = row["data"], self.spark.read.schema("data string").parquet(f"{self.root}/folded/{row['folded']}")
        if not self._names("batches"):
            return last, data, []
        live = self.spark.read.schema("batch string, data string").json(f"{self.root}/batches").select("data")
        if folded is not None:
            live = live.join(folded, "data", "left_anti")
        return last, data, sorted(r[0] for r in live.collect())

    def compact(self) -> None:
        """Fold all batches into one folder and publish a snapshot that lists them; a second compaction at the same time gives way."""
        last, data, live = self._state()
        if len(live) + (data is not None) < 2:
            return
        new, folded = uuid.uuid4().hex, uuid.uuid4().hex
        self._sum([*live, *([data] if data else [])]).write.parquet(f"{self.root}/data/{new}")
        listed = self.spark.createDataFrame([(x,) for x in live], "data string")
        if last:
            old = self.spark.read.schema("data string, folded string").json(f"{self.root}/snapshots/{last:012d}.json").first()["folded"]
            listed = listed.unionByName(self.spark.read.schema("data string").parquet(f"{self.root}/folded/{old}"))
        listed.write.parquet(f"{self.root}/folded/{folded}")
        if not self._publish(f"snapshots/{last + 1:012d}.json", {"data": new, "folded": folded}):
            self._fs.delete(self._path(f"data/{new}"), True)
            return
        for old in [*live, *([data] if data else [])]:
            self._fs.delete(self._path(f"data/{old}"), True)

    def _sum(self, folders: list[str]) -> DataFrame:
        rows = self.spark.read.schema(_SCHEMA).parquet(*[f"{self.root}/data/{x}" for x in folders])
        return rows.groupBy("source", "lang", "tokenizer").agg(F.sum("docs").alias("docs"), F.sum("tokens").alias("tokens")).where("docs <> 0 or tokens <> 0")

    def totals(self) -> DataFrame:
        _, data, live = self._state()
        folders = [*live, *([data] if data else [])]
        return self._sum(folders) if folders else self.spark.createDataFrame([], _SCHEMA)
