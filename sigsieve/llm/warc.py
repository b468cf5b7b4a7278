"""WARC records: reading, writing, and the builder of derivative records.

The builder converts each response record into two linked records: ``metadata`` (what the
response held: status, type, title, links, lengths) and ``conversion`` (plain text). Both name
the response in WARC-Refers-To, with its target URI and date, and carry the source's HTTP
headers and payload digest; each block has a digest of its own. Identifiers are derived from
the response's, so reruns agree and a derivative can be traced without an index.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import html
import io
import re
import uuid
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sigsieve.llm.common import text_batches

RECORD = T.StructType([
    T.StructField("record_id", T.StringType()), T.StructField("warc_type", T.StringType()), T.StructField("target_uri", T.StringType()),
    T.StructField("warc_date", T.StringType()), T.StructField("refers_to", T.StringType()), T.StructField("content_type", T.StringType()),
    T.StructField("headers", T.MapType(T.StringType(), T.StringType())), T.StructField("block", T.BinaryType()),
])
NAMES = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")
EPOCH = "1970-01-01T00:00:00Z"
# Elements whose content isn't text, and elements that end a line.
SILENT = ("script", "style", "noscript", "template", "iframe", "svg")
BLOCKS = ("address", "article", "aside", "blockquote", "br", "dd", "div", "dl", "dt", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "header", "hr", "li", "main", "nav", "ol", "p", "pre", "section", "table", "td", "th", "tr", "ul", "title")

_SILENT = re.compile(rf"<!--.*?(?:-->|\Z)|<({'|'.join(SILENT)})\b[^>]*>.*?(?:</\1\s*>|\Z)", re.S | re.I)
_BLOCK = re.compile(rf"</?(?:{'|'.join(BLOCKS)})\b[^>]*>", re.I)
_TAG = re.compile(r"<[!/?a-zA-Z][^>]*(?:>|\Z)")
_TITLE = re.compile(r"<title\b[^>]*>(.*?)</title\s*>", re.S | re.I)
_LINK = re.compile(r"<a\b[^>]*?\bhref\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_CHARSET = re.compile(rb"charset\s*=\s*[\"']?([A-Za-z0-9_.:-]+)", re.I)


def digest(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_urn(*parts: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(NAMES, chr(0).join(parts))}>"


def plain_text(markup: str) -> str:
    """Visible text: lines by block elements, runs of white space as one, entities resolved."""
    text = _TAG.sub("", _BLOCK.sub("\n", _SILENT.sub(" ", markup)))
    if "&" in text:
        text = html.unescape(text)
    return "\n".join(line for line in (" ".join(x.split()) for x in text.split("\n")) if line)


def split_http(block: bytes) -> tuple[str, dict[str, str], bytes]:
    """Status line, headers (names folded, repeats joined) and body of an HTTP response."""
    head, gap, body = block.partition(b"\r\n\r\n")
    if not gap:
        head, gap, body = block.partition(b"\n\n")
    lines = head.decode("latin-1").splitlines()
    if not lines or not lines[0].startswith("HTTP/"):
        return "", {}, block
    out: dict[str, str] = {}
    for line in lines[1:]:
        name, colon, value = line.partition(":")
        if colon:
            name = name.strip().lower()
            out[name] = f"{out[name]}, {value.strip()}" if name in out else value.strip()
    return lines[0], out, body


#: Most bytes a compressed body may unfold to; what would be larger is left as it is.
UNFOLDED = 1 << 28


def unfold(body: bytes, limit: int = UNFOLDED) -> bytes:
    """A gzip (all members), zlib or raw deflate body decompressed; as it is if broken or too large."""
    for wbits in (47, -15):
        out, rest = b"", body
        try:
            while rest:
                d = zlib.decompressobj(wbits)
                out += d.decompress(rest, limit + 1 - len(out))
                if len(out) > limit or not d.eof:
                    break
                rest = d.unused_data if wbits == 47 and d.unused_data[:2] == b"\x1f\x8b" else b""
            if len(out) <= limit and d.eof:
                return out
        except zlib.error:
            pass
    return body


def decode_body(headers: dict[str, str], body: bytes) -> str:
    """Body as text: chunks joined, compression undone, charset from header, then markup, then UTF-8."""
    if "chunked" in headers.get("transfer-encoding", "").lower():
        joined, rest = [], body
        while rest:
            size, gap, rest = rest.partition(b"\r\n")
            try:
                n = int(size.split(b";")[0], 16) if gap else 0
            except ValueError:
                n = 0
            if not n:
                break
            joined.append(rest[:n])
            rest = rest[n + 2 :]
        body = b"".join(joined)
    coding = headers.get("content-encoding", "").lower()
    if body and ("gzip" in coding or "deflate" in coding):
        body = unfold(body)
    m = _CHARSET.search(headers.get("content-type", "").encode()) or _CHARSET.search(body[:2048])
    try:
        return body.decode(m[1].decode() if m else "utf-8", "replace")
    except LookupError:
        return body.decode("utf-8", "replace")


def derive(record_id: str, uri: str | None, date: str, headers: dict[str, str], block: bytes) -> list[tuple]:
    """The metadata and the conversion record of one response record.

    Both carry every header of the response, prefixed ``WARC-Source-``, and its HTTP headers.
    """
    status, http, body = split_http(block)
    markup = decode_body(http, body)
    text = plain_text(markup)
    title = _TITLE.search(markup)
    links = [html.unescape(next(g for g in m if g is not None and g != "") if any(m) else "") for m in _LINK.findall(markup)]
    payload = headers.get("WARC-Payload-Digest") or digest(body)
    conversion_id, metadata_id = record_urn(record_id, "conversion"), record_urn(record_id, "metadata")
    fields = [("status", status), ("title", " ".join(html.unescape(title[1]).split()) if title else ""), ("payload-length", str(len(body))), ("text-length", str(len(text))), ("outlinks", str(len(links)))]
    fields += [(f"http-{k}", v) for k, v in sorted(http.items())] + [("outlink", x) for x in links]
    meta = "".join(f"{k}: {' '.join(v.split())}\r\n" for k, v in fields).encode()
    plain = text.encode("utf-8", "replace")
    source = {"WARC-Source-" + (k[5:] if k[:5].lower() == "warc-" else k): v or "" for k, v in headers.items()}

    def record(own, kind, media, data, other):
        h = {"WARC-Refers-To": record_id, "WARC-Refers-To-Target-URI": uri or "", "WARC-Refers-To-Date": date, "WARC-Block-Digest": digest(data), "WARC-Concurrent-To": other}
        h |= source | {"WARC-Source-Payload-Digest": payload} | {f"WARC-Source-HTTP-{k}": v for k, v in sorted(http.items())}
        return own, kind, uri, date, record_id, media, h, data

    return [record(metadata_id, "metadata", "application/warc-fields", meta, conversion_id), record(conversion_id, "conversion", "text/plain; charset=utf-8", plain, metadata_id)]


def responses_from_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", date: str = EPOCH) -> DataFrame:
    """Response records of crawled pages; the page's id stays as first column.

    Null or empty markup gives an empty body, a null URL an empty target; the record's
    identifier depends on id and URL, so repeated rows share one.
    """

    def run(batches):
        for batch in batches:
            rows = []
            for key, url, body in zip(*(batch.column(c).to_pylist() for c in ("id", "url", "html")), strict=True):
                data = (body or "").encode("utf-8", "replace")
                block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(data) + data
                headers = {"WARC-Payload-Digest": digest(data), "WARC-Block-Digest": digest(block)}
                rows.append((key, record_urn("" if key is None else str(key), url or "", "response"), "response", url, date, None, "application/http; msgtype=response", list(headers.items()), block))
            yield _batch(rows, "id", pa.int64())

    text_batches(pages.sparkSession)
    source = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    schema = T.StructType([T.StructField("id", T.LongType()), *RECORD.fields])
    return source.mapInArrow(run, schema).withColumnRenamed("id", id_col)


def _batch(rows: list[tuple], key: str | None = None, kind: pa.DataType | None = None) -> pa.RecordBatch:
    own = [(key, kind)] if key else []
    text = pa.string()
    fields = [*own, *[(n, text) for n in ("record_id", "warc_type", "target_uri", "warc_date", "refers_to", "content_type")], ("headers", pa.map_(text, text)), ("block", pa.binary())]
    cols = list(zip(*rows, strict=True)) if rows else [[] for _ in fields]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(cols, fields, strict=True)], [n for n, _ in fields])


def build_derivatives(records: DataFrame, keep: str | None = None) -> DataFrame:
    """Metadata and conversion records of all response records; other types are passed over.

    ``records`` has the columns of RECORD (others are ignored, but for ``keep``, a long that is
    carried along). A null block counts as empty, null headers as none, a null id gives
    derivatives of an anonymous response. Two rows come from each response, repeated ones too.
    """

    def run(batches):
        for batch in batches:
            names = batch.schema.names
            rows = []
            for r in zip(*(batch.column(c).to_pylist() for c in names), strict=True):
                x = dict(zip(names, r, strict=True))
                for d in derive(x["record_id"] or "", x["target_uri"], x["warc_date"] or EPOCH, dict(x["headers"] or ()) | ({"Content-Type": x["content_type"]} if x["content_type"] else {}), x["block"] or b""):
                    rows.append(((x["keep"],) if keep else ()) + (*d[:6], list(d[6].items()), d[7]))
            yield _batch(rows, *(("keep", pa.int64()) if keep else ()))

    columns = [F.col(c) for c in ("record_id", "target_uri", "warc_date", "content_type", "headers", "block")]
    source = records.where("warc_type = 'response'").select(*([F.col(keep).cast("long").alias("keep")] if keep else []), *columns)
    if keep:
        return source.mapInArrow(run, T.StructType([T.StructField("keep", T.LongType()), *RECORD.fields])).withColumnRenamed("keep", keep)
    return source.mapInArrow(run, RECORD)


def serialise(record_id, warc_type, target_uri, warc_date, refers_to, content_type, headers, block, compress: bool = True) -> bytes:
    """One WARC 1.1 record, by default as a gzip member of its own."""
    fields = {"WARC-Type": warc_type, "WARC-Record-ID": record_id, "WARC-Date": warc_date or EPOCH}
    if target_uri:
        fields["WARC-Target-URI"] = target_uri
    fields |= {k: v for k, v in (headers or {}).items() if v is not None}
    if refers_to:
        fields["WARC-Refers-To"] = refers_to
    if content_type:
        fields["Content-Type"] = content_type
    fields["Content-Length"] = str(len(block or b""))
    head = "WARC/1.1\r\n" + "".join(f"{k}: {' '.join(str(v).split())}\r\n" for k, v in fields.items()) + "\r\n"
    data = head.encode("utf-8", "replace") + (block or b"") + b"\r\n\r\n"
    return gzip.compress(data, mtime=0) if compress else data


#: Header fields that have a column of their own.
OWN = {"WARC-Type", "WARC-Record-ID", "WARC-Date", "WARC-Target-URI", "WARC-Refers-To", "Content-Type", "Content-Length"}


def _length(fields: dict[str, str]) -> int:
    """The declared length of a block; 0 if it is missing or no number."""
    n = fields.get("Content-Length", "")
    return int(n) if re.fullmatch("[0-9]{1,18}", n) else 0


def _record(fields: dict[str, str], block: bytes) -> tuple:
    g = fields.get
    return g("WARC-Record-ID"), g("WARC-Type"), g("WARC-Target-URI"), g("WARC-Date"), g("WARC-Refers-To"), g("Content-Type"), {k: v for k, v in fields.items() if k not in OWN}, block


def parse(data: bytes):
    """Yields (record_id, type, uri, date, refers_to, content type, headers, block) of a WARC file.

    Lines before a record's first are passed over, so after a record without a usable length the
    next one is found again. A block that ends early is given as far as it goes.
    """
    stream = io.BufferedReader(gzip.GzipFile(fileobj=io.BytesIO(data))) if data[:2] == b"\x1f\x8b" else io.BytesIO(data)
    while line := stream.readline():
        if not line.startswith(b"WARC/"):
            continue
        fields: dict[str, str] = {}
        while (line := stream.readline().rstrip(b"\r\n")):
            name, _, value = line.decode("utf-8", "replace").partition(":")
            fields[name.strip()] = value.strip()
        yield _record(fields, stream.read(_length(fields)))


SEPARATOR = b"\r\n\r\nWARC/"


def join_pieces(pieces):
    """Records of (file, bytes between separators), in file order.

    A block that holds the separator itself comes in several pieces: they are joined until the
    declared length is reached. Pieces that begin no record are passed over. A block that ends
    early (a broken file, or a block with the separator that lies across two splits) is given as far
    as it goes, with its missing bytes in the header ``X-Missing-Bytes``.
    """
    file = fields = block = gap = None

    def done():
        n = _length(fields)
        return _record(fields | ({"X-Missing-Bytes": str(n - len(block))} if len(block) < n else {}), block[:n])

    for name, piece in pieces:
        if fields is not None and name == file and len(block) < _length(fields):
            block += (SEPARATOR if gap else b"WARC/") + piece  # without a gap the separator ended the header
            gap = True
            continue
        if fields is not None:
            yield done()
        file, fields = name, None
        head, gap, rest = piece.removeprefix(b"WARC/").partition(b"\r\n\r\n")
        lines = head.split(b"\r\n")
        if re.fullmatch(rb"[01]\.[0-9]+", lines[0].strip()):
            pairs = (x.decode("utf-8", "replace").partition(":") for x in lines[1:])
            fields, block = {k.strip(): v.strip() for k, c, v in pairs if c}, rest
    if fields is not None:
        yield done()


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """Records of all WARC files under a path, plain or gzip.

    Files are read as a stream of records by Spark's own reader: a plain file is split over tasks, a
    gzip file is one task's work, and no task holds more than a batch of records.
    """

    def run(batches):
        pieces = ((n.as_py(), p.as_py()) for b in batches for n, p in zip(b.column("file"), b.column("piece"), strict=True))
        rows, size = [], 0
        for r in join_pieces(pieces):
            rows.append((*r[:6], list(r[6].items()), r[7]))
            size += len(r[7])
            if len(rows) == 256 or size > 1 << 24:
                yield _batch(rows)
                rows, size = [], 0
        yield _batch(rows)

    text_batches(spark)
    # the text reader hands on each line's bytes as they are, whatever they encode
    pieces = spark.read.option("lineSep", SEPARATOR.decode()).text(path).select(F.col("_metadata.file_path").alias("file"), F.col("value").cast("binary").alias("piece"))
    return pieces.mapInArrow(run, RECORD)


def write_warc(records: DataFrame, path: str) -> None:
    """Writes each partition's records as rows of gzip members (Parquet of ``member`` bytes).

    The members of a partition, put one after another, are a WARC file; Spark's committer
    makes the write safe against lost and repeated tasks.
    """

    @F.arrow_udf(T.BinaryType())
    def member(*columns: pa.Array) -> pa.Array:
        rows = zip(*(c.to_pylist() for c in columns), strict=True)
        return pa.array([serialise(*r[:6], dict(r[6] or ()), r[7]) for r in rows], pa.binary())

    records.select(member(*RECORD.names).alias("member")).write.mode("errorifexists").parquet(path)


def page_derivatives(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Derivative records of pages, headers and blocks in full: (id, columns of RECORD, digests)."""
    records = build_derivatives(responses_from_pages(pages, id_col, url_col, html_col), keep=id_col)
    return records.withColumns({"block_digest": F.col("headers")["WARC-Block-Digest"], "payload_digest": F.col("headers")["WARC-Source-Payload-Digest"]})
