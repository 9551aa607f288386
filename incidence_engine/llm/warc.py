"""WARC archives: write captures, merge their index runs, read the records back.

Write. Each task writes one gzip-member-per-record archive in the shared folder and, whenever it holds
``run_size`` index entries, emits them as a run sorted by (URL key, timestamp, page id): memory is
bounded by a run. The archive's name has the task attempt's id, and the index is committed by Spark, so a
lost or repeated attempt leaves a file that nothing refers to.

Merge. Entries are dealt by range of (URL key, timestamp, page id), so one URL with a third of all
captures spreads over tasks; each task merges the k sorted runs of its range with a tournament tree of
losers. Partitions in order, and rows in order inside them, are the global capture history.

Read. The merged index says which records to read; each archive is read front to back by one task, its
records parsed, and the digest of each payload is computed from the bytes read.

Duplicates. Records with equal payloads of at least ``least`` bytes: the one with the smallest page id is a
response, the others are revisit records that name it and carry no payload. The table of repeated payloads is
broadcast only if it has at most ``broadcast_rows`` rows; beyond that it is joined by shuffle.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.llm.common import new_folder, table, text_or_empty, written
from incidence_engine.shipping import ship_package

LEAST_PAYLOAD = 100
_EPOCH = 1_700_000_000  # captures without a time get this second plus their page id


def url_key(url: str | None) -> str:
    """A sortable key: reversed host, then path and sorted query; no scheme, www prefix or fragment."""
    if not url:
        return ""
    rest = url.split("#", 1)[0]
    rest = rest.split("://", 1)[-1]
    host, slash, path = rest.partition("/")
    host = host.rpartition("@")[2].lower()
    host, _, port = host.partition(":")
    host = host.removeprefix("www.")
    path, mark, query = path.partition("?")
    query = "&".join(sorted(query.split("&"))) if mark else ""
    port = f":{port}" if port and port not in ("80", "443") else ""
    return f"{','.join(reversed(host.split('.')))}{port})/{path}{mark}{query}"


def record_id(page_id: int | None) -> str:
    return f"<urn:capture:{'none' if page_id is None else page_id}>"


def _page_of(identifier: str) -> int | None:
    name = identifier.strip("<>").rpartition(":")[2]
    return None if name == "none" else int(name)


def _timestamp(seconds: int) -> str:
    from datetime import datetime, timezone

    seconds = min(max(seconds, 0), 253_402_300_799)
    return datetime.fromtimestamp(seconds, timezone.utc).strftime("%Y-%m-%dT%H:%M:%SZ")


def build_record(page_id, url: str | None, seconds: int, payload: bytes, digest: str, keeper: int | None) -> bytes:
    """One record as bytes. ``keeper``: the page whose record this one revisits, or None."""
    target = "".join(c if "!" <= c <= "~" else "".join(f"%{b:02X}" for b in c.encode("utf-8", "replace")) for c in url or "")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if keeper is None else 'revisit'}",
        f"WARC-Record-ID: {record_id(page_id)}",
        f"WARC-Target-URI: {target or record_id(page_id).strip('<>')}",
        f"WARC-Date: {_timestamp(seconds)}",
        f"WARC-Payload-Digest: sha256:{digest}",
        "Content-Type: application/http;msgtype=response",
    ]
    if keeper is not None:
        head += [
            f"WARC-Refers-To: {record_id(keeper)}",
            "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest",
        ]
        payload = b""
    head.append(f"Content-Length: {len(http) + len(payload)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + http + payload + b"\r\n\r\n"


def _headers(block: bytes) -> dict[str, str]:
    lines = block.decode("utf-8", "replace").split("\r\n")
    return {name.strip().lower(): value.strip() for name, _, value in (line.partition(":") for line in lines[1:] if line)}


def parse_record(raw: bytes) -> dict:
    """Fields of a record: page_id, record_type, payload_bytes, payload_digest, refers_to, payload.

    The digest of a response is computed from its payload and must agree with its header.
    """
    head, _, rest = raw.partition(b"\r\n\r\n")
    if not head.startswith(b"WARC/"):
        raise ValueError("not a WARC record")
    fields = _headers(head)
    size = int(fields["content-length"])
    if len(rest) < size + 4 or rest[size : size + 4] != b"\r\n\r\n":
        raise ValueError("a WARC record is cut short")
    block = rest[:size]
    http, _, payload = block.partition(b"\r\n\r\n")
    stated = fields["warc-payload-digest"].partition(":")[2]
    revisit = fields["warc-type"] == "revisit"
    length = int(_headers(http)["content-length"]) if revisit else len(payload)
    digest = stated if revisit else hashlib.sha256(payload).hexdigest()
    if digest != stated:
        raise ValueError(f"the payload of {fields['warc-record-id']} does not have its digest")
    return {
        "page_id": _page_of(fields["warc-record-id"]),
        "record_type": fields["warc-type"],
        "payload_bytes": length,
        "payload_digest": digest,
        "refers_to": _page_of(fields["warc-refers-to"]) if revisit else None,
        "payload": payload,
    }


def loser_tree_merge(runs: list[list]) -> Iterator[tuple[int, int]]:
    """(run, position) of all entries of sorted ``runs`` in order; ties go to the earlier run.

    Inner nodes hold the loser of their match and node 0 the winner, so replacing the winner replays one
    path of log2(k) matches.
    """
    k = len(runs)
    if not k:
        return
    at = [0] * k
    done = (1,)

    def head(r: int) -> tuple:
        return (0, runs[r][at[r]], r) if at[r] < len(runs[r]) else (*done, None, r)

    def beats(a: int, b: int) -> bool:
        x, y = heads[a], heads[b]
        if x[0] != y[0]:
            return x[0] < y[0]
        return x[0] == 1 and a < b or x[0] == 0 and (x[1] < y[1] or x[1] == y[1] and a < b)

    heads = [head(r) for r in range(k)]
    tree = [-1] * k
    for r in range(k):  # each leaf climbs until it meets an empty node
        node, winner = (k + r) // 2, r
        while node and tree[node] >= 0:
            if beats(tree[node], winner):
                tree[node], winner = winner, tree[node]
            node //= 2
        tree[node] = winner
    while heads[tree[0]][0] == 0:
        r = tree[0]
        yield r, at[r]
        at[r] += 1
        heads[r] = head(r)
        node, winner = (k + r) // 2, r
        while node:
            if beats(tree[node], winner):
                tree[node], winner = winner, tree[node]
            node //= 2
        tree[0] = winner


def _open_fs(folder: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(folder) if ":/" in folder else (fs.LocalFileSystem(), folder)


def revisits(pages: DataFrame, least: int = LEAST_PAYLOAD, broadcast_rows: int = 200_000) -> DataFrame:
    """``pages`` (page_id, digest, bytes, ...) plus ``keeper``: the page that a repeat refers to, or null."""
    large = pages.where(F.col("bytes") >= least)
    repeated = large.groupBy("digest").agg(F.min("page_id").alias("__first"), F.count(F.lit(1)).alias("__n"))
    repeated = written(repeated.where("__n > 1 and __first is not null").drop("__n"), "payloads")
    side = F.broadcast(repeated) if repeated.count() <= broadcast_rows else repeated
    joined = pages.join(side.withColumnRenamed("digest", "__d"), F.col("digest") == F.col("__d"), "left")
    repeats = (F.col("bytes") >= least) & ~F.col("page_id").eqNullSafe(F.col("__first"))
    return joined.withColumn("keeper", F.when(repeats, F.col("__first"))).drop("__d", "__first")


def write_archives(pages: DataFrame, folder: str, run_size: int = 100_000) -> DataFrame:
    """Write ``pages`` (page_id, url, seconds, payload, digest, keeper); return the index in sorted runs."""
    ship_package(pages.sparkSession)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark import TaskContext

        task = TaskContext.get()
        name = f"{task.partitionId():06d}-{task.taskAttemptId()}.warc.gz"
        names = ["run", "seq", "urlkey", "seconds", "page_id", "file", "offset", "length"]
        types = [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64()]
        entries, runs, offset, out = [], 0, 0, None

        def sorted_run() -> pa.RecordBatch:
            nonlocal entries, runs
            entries.sort(key=lambda e: (e[0], e[1], e[2] is not None, e[2] or 0))
            rows = [(f"{name}:{runs}", n, e[0], e[1], e[2], name, e[3], e[4]) for n, e in enumerate(entries)]
            entries, runs = [], runs + 1
            return pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*rows), types)], names=names)

        try:
            for batch in batches:
                for page_id, url, seconds, payload, digest, keeper in zip(*(c.to_pylist() for c in batch.columns)):
                    if out is None:
                        fs, path = _open_fs(folder)
                        fs.create_dir(path, recursive=True)
                        out = fs.open_output_stream(f"{path}/{name}", compression=None)
                    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
                    member = packer.compress(build_record(page_id, url, seconds, payload, digest, keeper)) + packer.flush()
                    out.write(member)
                    entries.append((url_key(url), seconds, page_id, offset, len(member)))
                    offset += len(member)
                    if len(entries) >= run_size:
                        yield sorted_run()
        finally:
            if out is not None:
                out.close()
        if entries:
            yield sorted_run()

    columns = pages.select("page_id", "url", "seconds", "payload", "digest", "keeper")
    return columns.mapInArrow(
        run,
        "run string, seq long, urlkey string, seconds long, page_id long, file string, offset long, length long",
    )


def merge_index(index: DataFrame, most: int = 250_000) -> DataFrame:
    """The runs of ``index`` merged: rows in global order, with ``part`` and ``position`` stating it.

    Each task merges a range of keys of about ``most`` rows, whatever the input's size, so a task's memory is bounded; as the time and the page
    number are part of the range's key, a URL with any number of captures is dealt over as many ranges as it needs.
    """
    ship_package(index.sparkSession)
    schema = "part int, position long, urlkey string, seconds long, page_id long, file string, offset long, length long"

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        got = [b for b in batches if b.num_rows]
        if not got:
            return
        whole = pa.Table.from_batches(got).combine_chunks()
        cols = {n: whole.column(n).to_pylist() for n in ("run", "urlkey", "seconds", "page_id")}
        starts = [i for i, r in enumerate(cols["run"]) if not i or r != cols["run"][i - 1]]
        keys = [
            (u, s, p is not None, p or 0) for u, s, p in zip(cols["urlkey"], cols["seconds"], cols["page_id"])
        ]
        ends = [*starts[1:], len(keys)]
        order = [starts[r] + n for r, n in loser_tree_merge([keys[a:b] for a, b in zip(starts, ends)])]
        out = whole.take(pa.array(order, type=pa.int64())).drop_columns(["run", "seq"])
        out = out.add_column(0, "position", pa.array(range(len(order)), type=pa.int64()))
        out = out.add_column(0, "part", pa.array([part] * len(order), type=pa.int32()))
        yield from out.combine_chunks().to_batches(max_chunksize=10_000)

    rows = index.count()
    ranges = max(int(index.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-rows // most))
    ranged = index.repartitionByRange(ranges, "urlkey", "seconds", F.col("page_id").asc_nulls_first())
    return ranged.sortWithinPartitions("run", "seq").mapInArrow(run, schema)


def read_archives(index: DataFrame, folder: str, with_payload: bool = False) -> DataFrame:
    """Parse the records that ``index`` lists; its columns part, position and urlkey are kept."""
    ship_package(index.sparkSession)
    schema = (
        "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, "
        "part int, position long, urlkey string" + ", payload binary" * with_payload
    )

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        _, path = fs_path = _open_fs(folder)
        fs, (name, source) = fs_path[0], (None, None)
        types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.string(), pa.binary()]
        names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "part", "position", "urlkey", "payload"]
        width = len(names) - (not with_payload)

        def batch_of(rows: list) -> pa.RecordBatch:
            columns = list(zip(*rows))[:width]
            return pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(columns, types)], names=names[:width])

        rows, held = [], 0
        for batch in batches:
            for file, offset, length, part, position, key in zip(*(c.to_pylist() for c in batch.columns)):
                if file != name:
                    if source is not None:
                        source.close()
                    name, source = file, fs.open_input_file(f"{path}/{file}")
                source.seek(offset)
                r = parse_record(zlib.decompress(source.read(length), 31))
                rows.append((*(r[n] for n in names[:5]), part, position, key, r["payload"] if with_payload else None))
                held += len(r["payload"]) * with_payload + 200
                if held > 4_000_000:
                    yield batch_of(rows)
                    rows, held = [], 0
        if source is not None:
            source.close()
        if rows:
            yield batch_of(rows)

    wanted = index.select("file", "offset", "length", "part", "position", "urlkey")
    # a fixed number: adaptive coalescing sees the small index rows, not the archives behind them
    files = max(1, wanted.select("file").distinct().count())
    return wanted.repartition(files, "file").sortWithinPartitions("file", "offset").mapInArrow(run, schema)


def archive(pages: DataFrame, folder: str, least: int = LEAST_PAYLOAD) -> DataFrame:
    """Archive ``pages`` (page_id, url, html[, seconds]) under ``folder``; return the merged index.

    A null html is an empty payload, a null url has the empty key. Of rows that repeat the smallest page id and
    its payload, all are responses. Without ``seconds`` a capture's time is a fixed second plus its page id.
    """
    body = F.encode(text_or_empty("html"), "UTF-8")
    seconds = F.col("seconds") if "seconds" in pages.columns else F.lit(_EPOCH) + F.coalesce("page_id", F.lit(0))
    captures = pages.select(
        F.col("page_id").cast("long").alias("page_id"),
        F.col("url").cast("string").alias("url"),
        F.coalesce(seconds, F.lit(_EPOCH)).cast("long").alias("seconds"),
        body.alias("payload"),
        F.sha2(body, 256).alias("digest"),
        F.octet_length(body).cast("long").alias("bytes"),
    )
    runs = written(write_archives(revisits(captures, least), folder), "runs")
    return written(merge_index(runs), "captures")


def archived_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op5: every page as a record, written, indexed, merged and read back."""
    folder = new_folder(spark, "archives")
    return read_archives(archive(table(spark, sf_dir, "pages"), folder), folder)
