"""Web-archive derivatives: responses to linked metadata and conversion records.

A response record is the page with its HTTP head. From each come a metadata
record (JSON: the source's headers, digests, HTTP head and HTML facts) and a
conversion record (the visible text). Both name the response in WARC-Refers-To,
keep its target URI and date, and carry digests of their own blocks. Record ids
are name-based, so a repeated run yields the same files.

Defined results: null html is an empty payload, null urls an empty URI; null
dates take the given default; repeated rows give repeated records with equal
ids; an empty table gives no record; other columns take no part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .text import text_of

VERSION = "WARC/1.1"
EOL = "\r\n"
#: What ends a record, and so the line separator of a file of records.
RECORD_END = EOL + EOL

# Named entities and their characters; the ampersand comes last.
ENTITIES = {"&nbsp;": " ", "&lt;": "<", "&gt;": ">", "&quot;": '"', "&#39;": "'", "&apos;": "'", "&amp;": "&"}
# Elements whose content is not text.
HIDDEN = ["script", "style", "noscript", "template"]
# Elements that begin a new line of text.
BLOCKS = ["p", "br", "div", "li", "ul", "ol", "tr", "table", "h[1-6]", "article", "section", "header", "footer", "nav", "title", "body", "head", "blockquote", "pre", "hr"]


HIDDEN_TEXT = r"(?is)<!--.*?(?:-->|\z)|" + "|".join(rf"<{t}\b.*?(?:</{t}\s*>|\z)" for t in HIDDEN)
BLOCK_TAG = rf"(?i)</?(?:{'|'.join(BLOCKS)})\b[^>]*>"


def record_id(kind: str, *parts: Column) -> Column:
    h = F.md5(F.concat_ws("\n", F.lit(kind), *parts))
    cut = [F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *cut), F.lit(">"))


def digest(block: Column) -> Column:
    return F.concat(F.lit("sha-256:"), F.sha2(block, 256))


def strip(html: Column) -> Column:
    """Visible text: one line per block element, no blank lines."""
    s = F.regexp_replace(html, HIDDEN_TEXT, " ")
    s = F.regexp_replace(s, r"[ \t\r\n\f]+", " ")
    s = F.regexp_replace(s, BLOCK_TAG, "\n")
    s = F.regexp_replace(s, r"<[a-zA-Z/!?][^>]*>", "")
    for name, char in ENTITIES.items():
        s = F.replace(s, F.lit(name), F.lit(char))
    s = F.regexp_replace(s, r"[ \t]+", " ")
    s = F.regexp_replace(s, r" ?\n[ \n]*", "\n")
    return F.regexp_replace(s, r"^[ \n]+|[ \n]+$", "")


def responses(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html", date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """Response records of fetched pages: page_id, uri, date, id, http_head, payload, block_digest, payload_digest."""
    p = pages.select(F.col(page_id).alias("page_id"), text_of(url).alias("uri"), F.lit(date).alias("date"), text_of(html).alias("payload"))
    head = F.concat(F.lit(f"HTTP/1.1 200 OK{EOL}Content-Type: text/html; charset=utf-8{EOL}Content-Length: "), F.octet_length("payload").cast("string"))
    p = p.withColumn("http_head", head)
    p = p.withColumn("payload_digest", digest(F.col("payload")))
    return p.select("*", record_id("response", F.col("uri"), F.col("date"), F.col("payload_digest")).alias("id"), digest(F.concat("http_head", F.lit(RECORD_END), "payload")).alias("block_digest"))


def derive(resp: DataFrame) -> DataFrame:
    """One row per response with both derivatives' ids, blocks and digests."""
    d = resp.withColumn("text", strip(F.col("payload")))
    d = d.withColumns({"title": F.trim(F.regexp_replace(F.regexp_extract("payload", r"(?is)<title[^>]*>(.*?)</title", 1), r"[ \t\r\n\f]+", " ")), "n_links": F.size(F.regexp_extract_all("payload", F.lit(r"(?i)<a\s[^>]*href="), F.lit(0))).cast("long")})
    source = F.struct(F.col("id").alias("WARC-Record-ID"), F.lit("response").alias("WARC-Type"), F.col("uri").alias("WARC-Target-URI"), F.col("date").alias("WARC-Date"), F.col("block_digest").alias("WARC-Block-Digest"), F.col("payload_digest").alias("WARC-Payload-Digest"))
    facts = F.struct(source.alias("source"), F.col("http_head").alias("http_head"), F.struct(F.col("title").alias("title"), F.col("n_links").alias("links"), F.octet_length("payload").alias("length")).alias("html"))
    d = d.withColumn("metadata", F.to_json(facts))
    return d.select("page_id", "uri", "date", F.col("id").alias("refers_to"), "payload_digest", "title", "n_links", "metadata", "text", record_id("metadata", F.col("id")).alias("metadata_id"), digest(F.col("metadata")).alias("metadata_digest"), record_id("conversion", F.col("id")).alias("conversion_id"), digest(F.col("text")).alias("conversion_digest"))


def record(kind: str, id_: Column, uri: Column, date: Column, content_type: str, block: Column, block_digest: Column, refers_to: Column | None = None, payload_digest: Column | None = None) -> Column:
    """A record without its closing line breaks, which the writer adds."""
    fields = [("WARC-Type", F.lit(kind)), ("WARC-Record-ID", id_), ("WARC-Target-URI", F.replace(F.replace(uri, F.lit("\r"), F.lit("%0D")), F.lit("\n"), F.lit("%0A"))), ("WARC-Date", date)]
    fields += [("WARC-Refers-To", refers_to)] * (refers_to is not None)
    fields += [("WARC-Block-Digest", block_digest)]
    fields += [("WARC-Payload-Digest", payload_digest)] * (payload_digest is not None)
    fields += [("Content-Type", F.lit(content_type)), ("Content-Length", F.octet_length(block).cast("string"))]
    return F.concat(F.lit(VERSION + EOL), *[x for k, v in fields for x in (F.lit(k + ": "), v, F.lit(EOL))], F.lit(EOL), block)


def metadata_records(d: DataFrame) -> DataFrame:
    return d.select(record("metadata", F.col("metadata_id"), F.col("uri"), F.col("date"), "application/json", F.col("metadata"), F.col("metadata_digest"), F.col("refers_to")).alias("value"))


def conversion_records(d: DataFrame) -> DataFrame:
    return d.select(record("conversion", F.col("conversion_id"), F.col("uri"), F.col("date"), "text/plain", F.col("text"), F.col("conversion_digest"), F.col("refers_to")).alias("value"))


def response_records(r: DataFrame) -> DataFrame:
    block = F.concat("http_head", F.lit(RECORD_END), "payload")
    return r.select(record("response", F.col("id"), F.col("uri"), F.col("date"), "application/http; msgtype=response", block, F.col("block_digest"), payload_digest=F.col("payload_digest")).alias("value"))


def write(records: DataFrame, path: str, compression: str = "gzip") -> None:
    """Each partition as one file of records, by Spark's own writer."""
    records.select("value").write.mode("overwrite").option("lineSep", RECORD_END).option("compression", compression).text(path)


def read(spark, path: str) -> DataFrame:
    """Records of a file set: headers map<string,string>, block binary. Lengths, not line breaks, end a record; a file is read up to a length that is no number.

    A file is one row, so files should stay well below 2 GB, as ``write`` leaves them for partitions of that size.
    """
    import gzip

    def split(batches):
        import pyarrow as pa

        for batch in batches:
            heads, blocks = [], []
            for raw in batch.column(0).to_pylist():
                data = gzip.decompress(raw) if raw[:2] == b"\x1f\x8b" else raw
                at = 0
                while (end := data.find(b"\r\n\r\n", at)) >= 0:
                    lines = data[at:end].decode("utf-8", "replace").split(EOL)
                    head = dict(x.split(": ", 1) for x in lines[1:] if ": " in x)
                    length = head.get("Content-Length", "0")
                    if not length.isdecimal():
                        break  # nothing tells where the next record begins
                    n = int(length)
                    heads.append(list(head.items()))
                    blocks.append(data[end + 4 : end + 4 + n])
                    at = end + 4 + n + 4
            yield pa.RecordBatch.from_arrays([pa.array(heads, pa.map_(pa.string(), pa.string())), pa.array(blocks, pa.binary())], ["headers", "block"])

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(split, "headers map<string,string>, block binary")
