"""Collections of sequences to search: files, and stand-ins made from the test tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kdiff.functions.alphabet import FOLDS, fold4, fold27
from kdiff.schemas import check_corpus

NAMES = ("doc27", "doc4", "conv27", "flags6", "events5", "sign4")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load(spark: SparkSession, sf_dir: str, name: str, where: Column | None = None, at_least: int = 1) -> DataFrame:
    """(doc_id, seq) of one stand-in; ``where`` is applied to the source table, below everything else.

    flags6 has a sequence for each supplier and events5 one for each user, in order of time; both are
    bounded by one key's rows. Null and empty sequences, and those shorter than ``at_least``, have no row.
    """
    source = {"doc27": "documents", "doc4": "documents", "conv27": "conversations", "flags6": "lineitem", "events5": "events", "sign4": "embeddings"}[name]
    rows = table(spark, sf_dir, source)
    rows = rows if where is None else rows.where(where)
    if name in ("doc27", "doc4"):
        out = rows.select("doc_id", (fold27 if name == "doc27" else fold4)(F.col("text")).alias("seq"))
    elif name == "conv27":
        out = rows.select(F.xxhash64("conv_id", "turn").alias("doc_id"), fold27(F.col("text")).alias("seq"))
    elif name == "flags6":
        letter = F.translate(F.concat(F.translate("l_returnflag", "ANR", "012"), F.translate("l_linestatus", "FO", "01")), "", "")
        letter = F.substring(F.lit("abcdef"), F.substring(letter, 1, 1).cast("int") * 2 + F.substring(letter, 2, 1).cast("int") + 1, F.lit(1))
        line = F.struct("l_orderkey", "l_linenumber", "l_returnflag", "l_linestatus", letter.alias("letter"))
        out = rows.groupBy(F.col("l_suppkey").cast("bigint").alias("doc_id")).agg(F.array_join(F.transform(F.array_sort(F.collect_list(line)), lambda x: x["letter"]), "").alias("seq"))
    elif name == "events5":
        event = F.struct("ts", "event_id", F.substring("event_type", 1, 1).alias("letter"))
        out = rows.groupBy(F.col("user_id").alias("doc_id")).agg(F.array_join(F.transform(F.array_sort(F.collect_list(event)), lambda x: x["letter"]), "").alias("seq"))
    else:
        pairs = F.transform(F.sequence(F.lit(0), F.lit(31)), lambda i: F.when(F.col("embedding")[i * 2] >= 0, F.when(F.col("embedding")[i * 2 + 1] >= 0, "a").otherwise("c")).otherwise(F.when(F.col("embedding")[i * 2 + 1] >= 0, "g").otherwise("t")))
        out = rows.select(F.col("vec_id").alias("doc_id"), F.array_join(pairs, "").alias("seq"))
    return out.where(F.length("seq") >= at_least)


def read_lines(spark: SparkSession, path: str, fold: str = "none") -> DataFrame:
    """Each line of text files is a sequence; ids follow the content, so reading again gives the same."""
    return spark.read.text(path).select(F.xxhash64("value").alias("doc_id"), FOLDS[fold](F.col("value")).alias("seq"))


def read_table(spark: SparkSession, path: str, fmt: str, id_column: str, seq_column: str, fold: str = "none", **options) -> DataFrame:
    """Sequences in parquet, csv or json files."""
    rows = spark.read.format(fmt).options(**options).load(path)
    return check_corpus(rows.select(F.col(id_column).cast("bigint").alias("doc_id"), FOLDS[fold](F.col(seq_column).cast("string")).alias("seq")))


def read_fasta(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, name, seq) of FASTA files: records begin with '>'; sequence lines are put together.

    Files are read record by record, so a record is in one task whole.
    """
    records = spark.read.option("lineSep", ">").text(path).where(F.trim("value") != "")
    name = F.trim(F.regexp_extract("value", r"^([^\r\n]*)", 1))
    seq = F.lower(F.regexp_replace(F.regexp_replace("value", r"^[^\r\n]*", ""), r"\s", ""))
    return records.select(F.xxhash64(name).alias("doc_id"), name.alias("name"), seq.alias("seq"))


def _segments(most: int, overlap: int):
    """Pieces of FASTA records in one file split: at most ``most`` symbols, a new one at each header; each with its last symbols."""

    def run(batches):
        import pyarrow as pa

        def pieces():
            key, number, name, held, size = None, 0, None, [], 0
            for batch in batches:
                for line, file, block in zip(*(batch.column(c).to_pylist() for c in ("value", "file", "block")), strict=True):
                    head = line.startswith(">")
                    symbols = "" if head else "".join(line.split()).lower()
                    if key != (file, block) or head or size + len(symbols) > most:
                        if key and (size or name is not None):
                            yield (*key, number, name, "".join(held))
                            number += 1
                        key, number, name, held, size = (file, block), number if key == (file, block) else 0, None, [], 0
                    if head:
                        name = line[1:].strip()
                    for at in range(0, len(symbols), most):  # a line may be a whole record
                        if size + len(symbols[at : at + most]) > most:
                            yield (*key, number, name, "".join(held))
                            number, name, held, size = number + 1, None, [], 0
                        held.append(symbols[at : at + most])
                        size += len(held[-1])
            if key and (size or name is not None):
                yield (*key, number, name, "".join(held))

        for file, block, number, name, text in pieces():
            row = {"file": file, "block": block, "number": number, "name": name, "size": len(text), "tail": text[len(text) - overlap :] if overlap < len(text) else text, "seq": text}
            yield pa.RecordBatch.from_pylist([row], pa.schema([("file", pa.string()), ("block", pa.int64()), ("number", pa.int32()), ("name", pa.string()), ("size", pa.int64()), ("tail", pa.string()), ("seq", pa.string())]))

    return run


def read_fasta_stretches(spark: SparkSession, path: str, most: int = 1 << 20, overlap: int = 1024) -> DataFrame:
    """(doc_id, name, base, own, text): records of FASTA files as stretches of about ``most`` symbols with ``overlap`` symbols of context.

    A record of any length is read by many tasks. Each file split gives its pieces; which record and place
    they belong to follows from the pieces' sizes alone, one small row a piece, which Spark broadcasts or joins by the
    piece's key as its size allows. Searches take the result as a corpus. What stands before a file's first header is left out.
    """
    lines = spark.read.text(path).select("value", F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("block"))
    cut = lines.mapInArrow(_segments(most, overlap), "file string, block long, number int, name string, size long, tail string, seq string")
    order = Window.partitionBy("file").orderBy("block", "number")
    heads = cut.select("file", "block", "number", "name", "size", "tail").withColumn("record", F.sum(F.col("name").isNotNull().cast("int")).over(order))
    inside = Window.partitionBy("file", "record").orderBy("block", "number")
    before = inside.rowsBetween(Window.unboundedPreceding, -1)
    # context is made of the pieces before; each has its last symbols, so few of them hold enough
    tails = F.array_join(F.collect_list("tail").over(inside.rowsBetween(-8, -1)), "")
    places = heads.withColumns({"own": F.coalesce(F.sum("size").over(before), F.lit(0)), "of": F.first("name", ignorenulls=True).over(Window.partitionBy("file", "record")), "context": F.right(tails, F.lit(overlap))})
    places = places.where(F.col("of").isNotNull() & (F.col("size") > 0)).select("file", "block", "number", "own", F.col("of").alias("name"), "context")
    rows = cut.select("file", "block", "number", "seq").join(places, ["file", "block", "number"])
    return rows.select(F.xxhash64("name").alias("doc_id"), "name", (F.col("own") - F.length("context")).alias("base"), "own", F.concat("context", "seq").alias("text"))


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "error") -> None:
    """Results to files, partitioned on demand; ``fmt="noop"`` only computes."""
    writer = df.write.format(fmt).mode("overwrite" if fmt == "noop" else mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(*([] if fmt == "noop" else [path]))


def is_cut(corpus: DataFrame) -> bool:
    """The corpus comes as stretches with context, as ``read_fasta_stretches`` gives it, and is searched as it is."""
    return {"doc_id", "base", "own", "text"} <= set(corpus.columns)


def chunks(corpus: DataFrame, size: int, overlap: int) -> DataFrame:
    """(doc_id, base, own, text): stretches of ``size`` symbols with ``overlap`` symbols of context before them.

    ``base`` is the 0-based place of the text's first symbol, ``own`` of the first one that the stretch
    owns. What ends in a stretch is reported by it alone.
    """
    if is_cut(corpus):
        return corpus.select("doc_id", "base", "own", "text")
    size = max(size, overlap)
    corpus = check_corpus(corpus).where(F.length("seq") > 0)
    # one pass over a sequence, however long: pieces, then each with the end of the one before
    pieces = F.when(F.length("seq") <= size, F.array("seq")).otherwise(F.regexp_extract_all("seq", F.lit(f"(?s).{{1,{size}}}"), F.lit(0)))
    before = F.concat(F.array(F.lit("")), F.transform(F.slice("p", 1, F.size("p") - 1), lambda x: F.right(x, F.lit(overlap))))
    rows = corpus.select("doc_id", pieces.alias("p")).select("doc_id", F.posexplode(F.arrays_zip(before.alias("before"), F.col("p").alias("piece"))).alias("i", "z"))
    own = F.col("i").cast("bigint") * size
    return rows.select("doc_id", (own - F.length("z.before")).alias("base"), own.alias("own"), F.concat("z.before", "z.piece").alias("text"))


def event_order(events: DataFrame) -> DataFrame:
    """Events with their place in the user's sequence, from 1."""
    return events.withColumn("place", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")).cast("bigint"))
