"""SentencePiece encoding and decoding by a relational lattice.

1. The documents' distinct pre-tokens, chunk by chunk of the source files.
2. The lattice of each distinct pre-token: its substrings of bounded length are exploded and
   joined to the piece table (a vocabulary, of fixed size, broadcast), edges are grouped by
   pre-token, and a higher-order ``aggregate`` folds them into the best path (Viterbi).
3. Paths go back to the documents.  The ``hot`` pre-tokens that occur in most chunks are broadcast (their number
   is the bound); the others are written once for each chunk they occur in, in the order of the chunks, and the task that
   encodes a chunk reads that chunk's list only.  No text is shuffled.

A chunk is a range of rows of one input file, so it doesn't depend on how Spark splits the files.
Decoding joins the bytes of the pieces; it gives back every text exactly.

Defined results: a null text has null ids, the empty text none; equal rows get equal results;
input columns named like a result are replaced.
"""

from __future__ import annotations

import hashlib
import re
import uuid
from array import array
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.dataset as ds
from pyarrow import fs as pafs
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lpindex.llm import pieces as P
from lpindex.llm.common import clear, shared_dir, small_batches, table

#: Folders that the lists of rare pre-tokens are dealt to.
SLOTS = 1024
#: A worker's common paths, by run: made once for all of its tasks.
_COMMON: dict[str, dict] = {}


def piece_table(spark: SparkSession, model: str = P.MODEL) -> DataFrame:
    """The vocabulary as (piece, id, score); a vocabulary of more than 2**20 pieces isn't one."""
    rows = P.load(model).rows()
    if len(rows) > 1 << 20:
        raise ValueError("too many pieces to broadcast")
    return spark.createDataFrame(rows, "piece string, id int, score double")


def length_table(spark: SparkSession, model: str = P.MODEL) -> DataFrame:
    """(start, lengths): for the first three characters of longer pieces, how long a piece that begins with them, or a piece that they begin with, can be."""
    known, of = P.load(model), {}
    for piece in known.score:
        if len(piece) > 2:
            of.setdefault(piece[:3], {1, *([2] if piece[:2] in known.score else [])}).add(len(piece))
    return spark.createDataFrame([(k, sorted(v)) for k, v in of.items()], "start string, lengths array<int>")


def lattice(tokens: DataFrame, model: str = P.MODEL) -> DataFrame:
    """The best path of each distinct ``token``, as (token, path): piece ids; -1 - code point for an unknown character."""
    spark, known = tokens.sparkSession, P.load(model)
    token, size = F.col("token"), F.length("token")
    starts = tokens.where(size > 0).select("token", F.explode(F.sequence(F.lit(1), size)).alias("b"))
    # Of the substrings from a start on, those as long as no piece with its first three characters needn't be looked up.
    told = starts.withColumn("start", F.substring(token, F.col("b"), F.lit(3))).join(F.broadcast(length_table(spark, model)), "start", "left")
    spots = told.select("token", "b", F.explode(F.coalesce("lengths", F.array(F.lit(1), F.lit(2)))).alias("n")).where(F.col("n") <= size - F.col("b") + 1)
    parts = spots.select("token", "b", "n", F.substring(token, F.col("b"), F.col("n")).alias("piece"))
    edges = parts.join(F.broadcast(piece_table(spark, model)), "piece", "left").where("id is not null or n = 1")
    edge = F.struct((F.col("b") + F.col("n") - 1).alias("e"), (1 - F.col("b")).alias("b"), F.coalesce("id", -1 - _code_point(F.col("piece"))).alias("id"), F.coalesce("score", F.lit(known.unknown)).alias("s"))
    grouped = edges.groupBy("token").agg(F.sort_array(F.collect_list(edge)).alias("edges"))
    # Edges come by their end, the shortest first, which every place has.  The fold holds the best (score, -start, piece) of the
    # places before, and that of the last place apart: only a new place copies the list.  Of equal scores the longest
    # last piece wins, as its start is the smallest.
    place = lambda s, b, i: F.struct(s.alias("s"), b.alias("b"), i.alias("id"))
    zero = F.struct(F.array().cast("array<struct<s:double,b:int,id:int>>").alias("done"), place(F.lit(0.0), F.lit(0), F.lit(0)).alias("last"))

    def put(acc: Column, x: Column) -> Column:
        done, last = acc["done"], acc["last"]
        onward = F.struct(F.concat(done, F.array(last)).alias("done"), place(last["s"] + x["s"], x["b"], x["id"]).alias("last"))
        contend = F.struct(done.alias("done"), F.greatest(last, place(F.get(done, -x["b"])["s"] + x["s"], x["b"], x["id"])).alias("last"))
        return F.when(x["e"] + x["b"] == 1, onward).otherwise(contend)

    folded = grouped.select("token", F.aggregate("edges", zero, put, lambda acc: F.concat(acc["done"], F.array(acc["last"]))).alias("back"))
    # Back from the end: at each place on the path, its piece and where that starts.
    walk = F.aggregate(
        F.sequence(F.size("back") - 1, F.lit(1), F.lit(-1)),
        F.struct((F.size("back") - 1).alias("at"), F.array().cast("array<int>").alias("path")),
        lambda acc, i: F.when(i == acc["at"], F.struct((-F.get("back", i)["b"]).alias("at"), F.concat(F.array(F.get("back", i)["id"]), acc["path"]).alias("path"))).otherwise(acc),
        lambda acc: acc["path"],
    )
    return folded.select("token", walk.alias("path"))


def _code_point(char: Column) -> Column:
    """The code point of a character, from its UTF-8 bytes."""
    h = F.encode(char, "UTF-32")
    return F.conv(F.hex(h), 16, 10).cast("int")


def _chunked(docs: DataFrame, rows: int) -> DataFrame:
    """``docs`` with ``__chunk``: the same for a range of rows of one file, whichever task reads it."""
    chunk = F.xxhash64("_metadata.file_path", F.floor(F.col("_metadata.row_index") / rows)).alias("__chunk")
    try:
        return docs.select("*", chunk)
    except AnalysisException:  # not read from files
        return table(docs).select("*", chunk)


def encode(docs: DataFrame, text: str = "text", model: str = P.MODEL, keep: list[str] | None = None, hot: int = 300_000, chunk_rows: int = 8192, lattice_rows: int = 20_000, with_ids: bool = True, digest: bool = False) -> DataFrame:
    """``docs`` with ids, n_tokens and decoded_equal (the text decoded from the ids is the text).

    ``digest`` gives ids_sha256 (of the ids as little-endian 32-bit integers) and ``with_ids=False`` leaves out the ids.
    """
    spark, pieces = docs.sparkSession, P.load(model)
    small_batches(spark)
    extra = [*(["ids"] if with_ids else []), *(["ids_sha256"] if digest else []), "n_tokens", "decoded_equal"]
    source = _chunked(clear(docs.withColumn("__body", F.col(text)), *extra), chunk_rows)
    columns = [c for c in source.columns if c not in ("__body", "__chunk") and (keep is None or c in keep)]
    shipped = spark.sparkContext.broadcast(pieces)

    def distinct(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find, now, seen = re.compile(shipped.value.pattern).findall, None, set()

        def out():
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(seen), now, np.int64)), pa.array(seen, pa.string())], names=["chunk", "token"])

        for batch in batches:
            for chunk, body in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if chunk != now or len(seen) > 1_000_000:
                    if seen:
                        yield out()
                    now, seen = chunk, set()
                if body.is_valid and (t := body.as_py()):
                    seen.update(find(" " + t))
        if seen:
            yield out()

    listed = table(source.select("__chunk", "__body").mapInArrow(distinct, "chunk long, token string"))
    totals = table(listed.groupBy("token").agg(F.count(F.lit(1)).alias("n")))
    # So many pre-tokens a task that their edges are grouped in memory.
    tasks = totals.count() // lattice_rows + 1
    paths = table(lattice(totals.select("token").repartition(tasks, "token"), model))
    often = table(totals.where(F.length("token") <= 64).orderBy(F.desc("n"), "token").limit(hot).select("token"))
    # At most ``hot`` short pre-tokens: broadcast, and told to the tasks.
    common = paths.join(F.broadcast(often), "token", "left_semi")
    hot_paths = spark.sparkContext.broadcast(common.toArrow())
    rare = listed.select("chunk", "token").join(F.broadcast(often), "token", "left_anti").join(paths, "token").withColumn("slot", F.pmod("chunk", F.lit(SLOTS)).cast("int"))
    folder = f"{shared_dir(spark)}/paths-{uuid.uuid4().hex}"
    # A fixed number of folders; in their files the chunks come in order, so that statistics of row groups find one.
    rare.repartition("chunk").sortWithinPartitions("slot", "chunk").write.partitionBy("slot").option("maxRecordsPerFile", 4_000_000).parquet(folder)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, find = shipped.value, re.compile(shipped.value.pattern).findall

        def entries(found: pa.Table) -> dict:
            flat = found.column("path").combine_chunks()
            cut, ids = flat.offsets.to_numpy(), flat.values.to_numpy().astype(np.int32)
            raw, at = ids.tobytes(), (cut * 4).tolist()
            tokens = found.column("token").to_pylist()
            made = {token: raw[a:b] for token, a, b in zip(tokens, at, at[1:], strict=False)}
            for i in np.unique(np.searchsorted(cut, np.flatnonzero(ids < 0), "right") - 1).tolist():
                path = [[x] if x >= 0 else [own.byte_ids[c] for c in chr(-1 - x).encode()] for x in ids[cut[i] : cut[i + 1]].tolist()]
                made[tokens[i]] = array("i", chain.from_iterable(path)).tobytes()
            return made

        def rare_of(chunk: int) -> dict:
            files, root = pafs.FileSystem.from_uri(f"{folder}/slot={chunk % SLOTS}")
            if files.get_file_info(root).type == pafs.FileType.NotFound:
                return {}
            return entries(ds.dataset(root, filesystem=files, format="parquet").to_table(columns=["token", "path"], filter=ds.field("chunk") == chunk))

        if folder not in _COMMON:
            _COMMON.clear()
            _COMMON[folder] = entries(hot_paths.value)
        common_ids, now = _COMMON[folder], None
        for batch in batches:
            names = batch.schema.names
            chunks, bodies = batch.column(names.index("__chunk")).to_pylist(), batch.column(names.index("__body"))
            result = {k: [] for k in extra}
            raws, texts = [], []
            for chunk, body in zip(chunks, bodies, strict=True):
                if chunk != now:
                    now, look = chunk, {**common_ids, **rare_of(chunk)}.__getitem__
                t = body.as_py()
                raw = b"".join(map(look, find(" " + t))) if t else b""
                raws.append(raw)
                texts.append(t)
                result["n_tokens"].append(len(raw) // 4)
                if digest:
                    result["ids_sha256"].append(hashlib.sha256(raw).hexdigest())
                if with_ids:
                    result["ids"].append(None if t is None else np.frombuffer(raw, np.int32))
            result["decoded_equal"] = own.spell(raws, texts)
            arrays = []
            for k in extra:
                if k == "ids":
                    cut = np.cumsum([0, *[0 if x is None else len(x) for x in result[k]]])
                    values = np.concatenate([np.zeros(0, np.int32), *[x for x in result[k] if x is not None]])
                    arrays.append(pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(values), mask=pa.array([x is None for x in result[k]])))
                else:
                    arrays.append(pa.array(result[k], {"n_tokens": pa.int64(), "decoded_equal": pa.bool_(), "ids_sha256": pa.string()}[k]))
            yield pa.RecordBatch.from_arrays([*[batch.column(i) for i, n in enumerate(names) if n not in ("__chunk", "__body")], *arrays], names=[*[n for n in names if n not in ("__chunk", "__body")], *extra])

    sent = source.select(*columns, "__chunk", "__body")
    kinds = {"ids": T.ArrayType(T.IntegerType()), "ids_sha256": T.StringType(), "n_tokens": T.LongType(), "decoded_equal": T.BooleanType()}
    schema = T.StructType([*sent.drop("__chunk", "__body").schema.fields, *[T.StructField(k, kinds[k]) for k in extra]])
    return sent.mapInArrow(run, schema)


def decode(encoded: DataFrame, ids: str = "ids", to: str = "text", model: str = P.MODEL) -> DataFrame:
    """``encoded`` with the texts that the ids stand for."""
    shipped = encoded.sparkSession.sparkContext.broadcast(P.load(model))
    base = clear(encoded.withColumn("__ids", F.col(ids)), to)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [None if x is None else shipped.value.decode(x) if x else "" for x in batch.column(batch.num_columns - 1).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(texts, pa.string())], names=[*batch.schema.names[:-1], to])

    return base.mapInArrow(run, T.StructType([*base.drop("__ids").schema.fields, T.StructField(to, T.StringType())]))
