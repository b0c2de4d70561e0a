"""WARC archives compressed record by record with a Zstandard dictionary.

An archive is a sequence of frames: first a skippable frame that holds the dictionary, then one
Zstandard frame per record.  The dictionary is trained on a bounded sample of records, the same for all
archives of a run.  Records with equal payloads of at least ``REVISIT_BYTES`` bytes are stored once:
the one with the smallest ``page_id`` is a response, the others are revisits that name it.

Tasks stream records to the shared file system through ``pyarrow.fs`` under an attempt's own name and
rename when done; only files in the returned manifest count, so a lost executor or a repeated task
leaves no half file in the result.

Defined cases: null html is an empty payload, null url an empty target; rows that repeat the smallest
``page_id`` of a payload are responses each; a null ``page_id`` is never chosen while the payload has a
row with an id, and if none has one, all its rows are responses; an empty table gives no archives and
no rows; further columns of the input are left out.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .scratch import Workspace

#: Fixed value of the format: magic number of the skippable frame with the dictionary.
DICTIONARY_MAGIC = 0x184D2A5D
REVISIT_BYTES = 100
#: The dictionary's sample: records of at most SAMPLE_RECORD bytes, SAMPLE_RECORDS of them at most.
SAMPLE_RECORDS, SAMPLE_RECORD, DICTIONARY_BYTES = 600, 32 << 10, 112 << 10
LEVEL = 3
SALTS = 8
ARCHIVE_BYTES = 1 << 30
FETCHED = "2024-01-01T00:00:00Z"


def build_dictionary(samples: list[bytes]) -> bytes:
    """Dictionary of the samples; raw content where they are too few to train on; empty for none."""
    import zstandard

    samples = [s for s in samples if s]
    if not samples:
        return b""
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[-DICTIONARY_BYTES:]


def _open(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def record_bytes(kind: str, page_id, url: str, payload: bytes, digest: str, refers_to) -> bytes:
    """One WARC/1.1 record.  A revisit carries no payload but its length and digest."""
    body = payload if kind == "response" else b""
    head = {"WARC-Type": kind, "WARC-Record-ID": f"<urn:page:{'' if page_id is None else page_id}>",
            "WARC-Target-URI": "".join(c for c in url if c not in "\r\n"), "WARC-Date": FETCHED,
            "WARC-Payload-Digest": f"sha256:{digest}", "X-Payload-Length": str(len(payload))}
    if kind == "revisit":
        head |= {"WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest",
                 "WARC-Refers-To": f"<urn:page:{refers_to}>"}
    else:
        head["Content-Type"] = "text/html; charset=utf-8"
    head["Content-Length"] = str(len(body))
    lines = "".join(f"{k}: {v}\r\n" for k, v in head.items())
    return b"WARC/1.1\r\n" + lines.encode("utf-8", "surrogatepass") + b"\r\n" + body + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "surrogatepass").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines[1:])
    size = int(fields["Content-Length"])
    if rest[size:] != b"\r\n\r\n":
        raise ValueError("record length does not match its header")
    return fields, rest[:size]


class ArchiveWriter:
    """Frames to an open binary stream: dictionary first, then record after record."""

    def __init__(self, out, dictionary: bytes):
        import zstandard

        self.out, self.size = out, 0
        trained = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
        self.packer = zstandard.ZstdCompressor(level=LEVEL, dict_data=trained, write_content_size=True, write_checksum=True)
        if dictionary:
            self._put(struct.pack("<II", DICTIONARY_MAGIC, len(dictionary)) + dictionary)

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.size += len(data)

    def add(self, record: bytes) -> None:
        self._put(self.packer.compress(record))


def read_archive(stream) -> Iterator[bytes]:
    """Records of an archive, one frame at a time."""
    import zstandard

    head, dictionary = stream.read(8), b""
    if len(head) == 8 and struct.unpack("<II", head)[0] == DICTIONARY_MAGIC:
        size = struct.unpack("<II", head)[1]
        dictionary, head = stream.read(size), b""
    unpacker = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)
    rest = bytes(head)
    while True:
        if not rest:
            rest = stream.read(1 << 20)
            if not rest:
                return
        frame, parts = unpacker.decompressobj(), []
        while not frame.eof:
            if not rest:
                rest = stream.read(1 << 20)
                if not rest:
                    raise ValueError("archive ends inside a record")
            parts.append(frame.decompress(rest))
            rest = frame.unused_data if frame.eof else b""
        yield b"".join(parts)


def _writer(target: str, dictionary: bytes):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, done = TaskContext.get(), []
        files, folder = _open(target)
        out = writer = name = None
        count = 0

        def close():
            nonlocal out
            out.close()
            files.move(f"{folder}/{name}.open-{task.taskAttemptId()}", f"{folder}/{name}")
            done.append((f"{target}/{name}", count, writer.size))
            out = None

        for batch in batches:
            for row in batch.to_pylist():
                if out is None:
                    name, count = f"part-{task.partitionId():05d}-{task.taskAttemptId()}-{len(done):03d}.warc.zst", 0
                    out = files.open_output_stream(f"{folder}/{name}.open-{task.taskAttemptId()}")
                    writer = ArchiveWriter(out, dictionary)
                payload = (row["html"] or "").encode("utf-8", "surrogatepass")
                writer.add(record_bytes(row["record_type"], row["page_id"], row["url"] or "", payload, row["digest"], row["refers_to"]))
                count += 1
                if writer.size >= ARCHIVE_BYTES:
                    close()
        if out is not None:
            close()
        yield pa.RecordBatch.from_arrays([pa.array([d[0] for d in done], pa.string()), pa.array([d[1] for d in done], pa.int64()),
                                          pa.array([d[2] for d in done], pa.int64())], names=["path", "records", "bytes"])
    return run


def decide(space: Workspace, pages: DataFrame) -> DataFrame:
    """pages with digest, record_type and refers_to.

    Only payloads that occur more than once need a partner; their table is written, so that Spark knows
    its size and ships it to the pages while it is small, and joins by shuffle beyond that, under keys in SALTS
    parts for a payload that very many pages have.  Pages with short payloads, often the same, meet nothing and are
    spread by their own hash.
    """
    hashed = pages.select("page_id", "url", "html", F.sha2(F.encode(F.coalesce("html", F.lit("")), "UTF-8"), 256).alias("digest"),
                          F.octet_length(F.coalesce("html", F.lit(""))).alias("n_bytes"))
    twice = space.put(hashed.where(F.col("n_bytes") >= REVISIT_BYTES).groupBy("digest")
                      .agg(F.min("page_id").alias("first_id"), F.count(F.lit(1)).alias("n"))
                      .where("n > 1 AND first_id IS NOT NULL").select("digest", "first_id"), "repeated")
    own = F.xxhash64("page_id", "url")
    hashed = hashed.withColumn("salt", F.when(F.col("n_bytes") >= REVISIT_BYTES, F.pmod(own, F.lit(SALTS))).otherwise(own))
    dealt = twice.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    again = F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    return hashed.join(dealt, ["digest", "salt"], "left").select(
        "page_id", "url", "html", "digest", F.when(again, "revisit").otherwise("response").alias("record_type"),
        F.when(again, F.col("first_id")).alias("refers_to"))


def write_archives(spark: SparkSession, pages: DataFrame, target: str | None = None) -> DataFrame:
    """Write the archives below ``target`` (or scratch) and return their manifest: path, records, bytes."""
    space = Workspace(spark, "warc")
    target = target or space.path("archives")
    pages = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"),
                         F.col("html").cast("string").alias("html"))
    fits = pages.where(F.octet_length("html") <= SAMPLE_RECORD).select("html", F.xxhash64("page_id", "url").alias("o"))
    # ranks first, so that tasks send numbers and not records; ties at the last rank are one record
    ranks = fits.select("o").distinct().orderBy("o").limit(SAMPLE_RECORDS)
    chosen = fits.join(F.broadcast(ranks), "o").groupBy("o").agg(F.min("html").alias("html")).orderBy("o")
    dictionary = build_dictionary([r.html.encode("utf-8", "surrogatepass") for r in chosen.collect()])
    decided = decide(space, pages)
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(target)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(where)
    return space.put(decided.mapInArrow(_writer(target, dictionary), "path string, records bigint, bytes bigint"), "manifest")


def _reader(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64()]
    ident = lambda s: int(s[len("<urn:page:"):-1]) if len(s) > len("<urn:page:>") else None
    rows: list[tuple] = []

    def flush():
        cols = list(zip(*rows)) or [[] for _ in names]
        out = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=names)
        rows.clear()
        return out

    for batch in batches:
        for path in batch.column(0).to_pylist():
            files, inner = _open(path)
            with files.open_input_stream(inner, compression=None) as stream:
                for raw in read_archive(stream):
                    head, body = parse_record(raw)
                    if head["WARC-Type"] == "response":
                        size, digest, refers = len(body), hashlib.sha256(body).hexdigest(), None
                        if f"sha256:{digest}" != head["WARC-Payload-Digest"]:
                            raise ValueError("payload does not match its digest")
                    else:
                        size, digest = int(head["X-Payload-Length"]), head["WARC-Payload-Digest"].removeprefix("sha256:")
                        refers = ident(head["WARC-Refers-To"])
                    rows.append((ident(head["WARC-Record-ID"]), head["WARC-Target-URI"], size, digest, head["WARC-Type"], refers))
                    if len(rows) >= 2000:
                        yield flush()
    yield flush()


def read_archives(spark: SparkSession, manifest: DataFrame) -> DataFrame:
    """One row per record of the manifest's archives, an archive per task."""
    n = max(1, manifest.count())
    spread = manifest.select("path").repartition(min(n, 10_000))
    return spread.mapInArrow(_reader, "page_id bigint, url string, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return read_archives(spark, write_archives(spark, pages)).drop("url")


SQL = f"""
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT payload_digest, min(page_id) AS first_id FROM p WHERE payload_bytes >= {REVISIT_BYTES} GROUP BY payload_digest)
SELECT page_id, payload_bytes::BIGINT AS payload_bytes, payload_digest,
       CASE WHEN first_id IS NOT NULL AND page_id <> first_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN first_id IS NOT NULL AND page_id <> first_id THEN first_id END AS refers_to
FROM p LEFT JOIN f USING (payload_digest)
"""
