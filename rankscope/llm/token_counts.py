"""Token counts by a separator scan over flat token files.

A flat file is nothing but ids of a fixed width; each document ends with the end-of-document id,
and no index says where. Files are read in splits by as many tasks as the reader likes. A split
does not know how many bytes lie before it, so a block of it reports the separators at any byte
offset. A prefix scan over the blocks of a file then adds up their bytes, keeps the separators
that lie on a whole id, and carries the number of documents and the last separator over each
boundary, which stitches documents that span blocks, splits and tasks.

The splits come from Spark's line reader, which cuts at line feeds wherever they lie; no id is
read as text, and a separator holds no line feed, so none is ever cut in two.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankscope.llm import pieces
from rankscope.llm.common import shared_dir

BLOCK = 1 << 19  # bytes searched at once


def width_of(vocabulary: int) -> int:
    """Bytes of an id in a flat file."""
    return 2 if vocabulary <= 1 << 16 else 4


def separator(end: int, width: int) -> str:
    """The separator as the text of Spark's line end, which takes ids whose bytes are all under 128 and no line feed."""
    raw = end.to_bytes(width, "little")
    if any(b > 127 or b == 10 for b in raw):
        raise ValueError(f"the end-of-document id {end} cannot be the line end of a flat file")
    return raw.decode()


def write_flat(docs: DataFrame, model: str, path: str | None = None) -> str:
    """Writes flat files of the ids of docs' texts to path/kind=flat, one a partition, in the order of rows, and in the
    same pass the documents' ids with their place in the file to path/kind=ids.

    Null and empty texts become documents of no ids. Spark's own writer does the work, so any
    store works and a lost task is written anew; the separator is its line end.
    """
    path = path or f"{shared_dir(docs.sparkSession)}/flat-{uuid.uuid4().hex}"
    machine = pieces.load(model)
    width, end = width_of(len(machine.texts)), machine.end
    line = separator(end, width)
    held = docs.sparkSession.sparkContext.broadcast(machine)  # as large as the model

    def kernel(batches: Iterator):
        import pyarrow as pa

        encoder, kind, n = pieces.Encoder(held.value), np.uint16 if width == 2 else np.uint32, 0
        for batch in batches:
            for lo in range(0, batch.num_rows, 1000):
                rows = batch.slice(lo, 1000)
                found, _ = encoder.encode_all([t or "" for t in rows.column(1).to_pylist()])
                flat = [x.astype(kind).tobytes() for x in found]
                names = [f"{n + i}\t{'' if d is None else d}".encode() for i, d in enumerate(rows.column(0).to_pylist())]
                at = pa.array(np.arange(n, n + len(flat)), pa.int64())
                n += len(flat)
                for name, values in (("flat", flat), ("ids", names)):
                    yield pa.RecordBatch.from_arrays([pa.array([name] * len(values)), at, pa.array(values, pa.binary())], ["kind", "at", "value"])

    # each partition is sorted by kind and place, which is the order its files are written in
    rows = docs.select(docs["doc_id"].cast("long"), docs["text"]).mapInArrow(kernel, "kind string, at long, value binary").sortWithinPartitions("kind", "at")
    rows.select("kind", F.col("value").cast("string")).write.partitionBy("kind").option("lineSep", line).text(path)
    return path


def scan_kernel(raw: bytes, size: int = BLOCK):
    """file, start, line -> file, start, block, n_bytes, seps: offsets in the block of each separator, on a whole id or not."""
    last, first = raw[-1], raw[0]

    def found(data: bytes) -> np.ndarray:
        a = np.frombuffer(data, np.uint8)
        at = np.flatnonzero(a[len(raw) - 1 :] == last) if len(a) >= len(raw) else np.zeros(0, np.int64)
        at = at[a[at] == first]
        for i in range(1, len(raw) - 1):
            at = at[a[at + i] == raw[i]]
        return at

    def kernel(batches: Iterator):
        import pyarrow as pa

        key, block, held, n = None, 0, [], 0

        def out():
            data = b"\n".join(held) + b"\n"
            seps = found(data)
            return pa.RecordBatch.from_arrays([pa.array([key[0]]), pa.array([key[1]], pa.int64()), pa.array([block], pa.int64()), pa.array([len(data)], pa.int64()), pa.array([seps], pa.list_(pa.int64()))], ["file", "start", "block", "n_bytes", "seps"])

        for batch in batches:
            files, starts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for f, s, line in zip(files, starts, batch.column(2).to_pylist(), strict=True):
                if (f, s) != key or n >= size:
                    if held:
                        yield out()
                    block = block + 1 if (f, s) == key else 0
                    key, held, n = (f, s), [], 0
                held.append(line)
                n += len(line) + 1
        if held:
            yield out()

    return kernel


def scan(spark: SparkSession, path: str, end: int = 2, width: int = 2, size: int = BLOCK) -> DataFrame:
    """(file, ordinal, n_tokens) of each document in the flat files under path; ids behind the last separator belong to none.

    Files of any size: a file is searched by as many tasks as it has splits, each in blocks of
    about size bytes. An empty file has no document.
    """
    raw = separator(end, width).encode()
    lines = spark.read.option("lineSep", "\n").schema("value string").text(path)
    rows = lines.select(F.regexp_extract("_metadata.file_path", r"([^/]*)$", 1).alias("file"), F.col("_metadata.file_block_start").alias("start"), F.col("value").cast("binary").alias("line"))
    found = rows.mapInArrow(scan_kernel(raw, size), "file string, start long, block long, n_bytes long, seps array<long>")
    order = Window.partitionBy("file").orderBy("start", "block")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    placed = found.withColumn("base", F.coalesce(F.sum("n_bytes").over(before), F.lit(0)))
    whole = F.filter(F.transform("seps", lambda x: x + F.col("base")), lambda x: x % width == 0)
    aligned = placed.select("file", "start", "block", F.transform(whole, lambda x: (x / width).cast("long")).alias("seps"))
    stitched = aligned.select(
        "file",
        "seps",
        F.coalesce(F.sum(F.size("seps")).over(before), F.lit(0)).alias("docs"),
        F.coalesce(F.last(F.when(F.size("seps") > 0, F.element_at("seps", -1)), True).over(before), F.lit(-1).cast("long")).alias("carried"),
    )
    lengths = F.zip_with("seps", F.concat(F.array("carried"), F.slice("seps", 1, F.greatest(F.size("seps") - 1, F.lit(0)))), lambda x, y: x - y - 1)
    return stitched.where(F.size("seps") > 0).select("file", "docs", F.posexplode(lengths).alias("k", "n_tokens")).select("file", (F.col("docs") + F.col("k")).alias("ordinal"), "n_tokens")


def count_documents(docs: DataFrame, model: str) -> DataFrame:
    """(doc_id, n_tokens) for each row of docs, counted in the flat files written of it; docs is read once.

    Repeated rows are counted apart; a null id stays; null and empty texts have no tokens. Other
    columns are not read. A document that the files do not hold, or one too many, is an error.
    """
    spark, path = docs.sparkSession, write_flat(docs, model)
    machine = pieces.load(model)
    width = width_of(len(machine.texts))
    part = F.regexp_extract("file", r"^(.*)\.txt", 1).alias("part")
    form = spark.createDataFrame([], "part string, ordinal long, n_tokens long")
    if not docs.isEmpty():
        form = scan(spark, f"{path}/kind=flat", machine.end, width).select(part, "ordinal", "n_tokens")
        names = spark.read.option("lineSep", separator(machine.end, width)).schema("value string").text(f"{path}/kind=ids").select(F.regexp_extract("_metadata.file_path", r"([^/]*)$", 1).alias("file"), F.split("value", "\t").alias("x"))
        ids = names.select(part, F.col("x")[0].cast("long").alias("ordinal"), F.when(F.col("x")[1] != "", F.col("x")[1].cast("long")).alias("doc_id"), F.lit(True).alias("known"))
    else:
        ids = form.select("part", "ordinal", F.lit(None).cast("long").alias("doc_id"), F.lit(True).alias("known"))
    both = ids.join(form, ["part", "ordinal"], "full")
    checked = F.when(F.col("known"), F.col("n_tokens"))
    return both.select("doc_id", F.coalesce(checked, F.raise_error(F.lit("the flat files hold other documents than were written"))).cast("long").alias("n_tokens"))
