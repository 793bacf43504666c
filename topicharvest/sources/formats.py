"""Format handlers: raw bodies of several types, archives among them, become pages of HTML."""

from __future__ import annotations

import gzip
import html
import io
import re
import zipfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MAX_MEMBERS, MAX_BYTES, MAX_NESTING = 10_000, 1 << 28, 3


def _plain(body: bytes) -> str:
    return "<html><body><pre>" + html.escape(body.decode("utf-8", "replace")) + "</pre></body></html>"


def _as_is(body: bytes) -> str:
    return body.decode("utf-8", "replace")


HANDLERS: dict[str, Callable[[bytes], str]] = {"html": _as_is, "htm": _as_is, "txt": _plain, "md": _plain, "csv": _plain}


def unpacked(name: str, body: bytes, handlers: dict[str, Callable[[bytes], str]] = HANDLERS, depth: int = 0) -> Iterator[tuple[str, str, str]]:
    """(name, html, fault) of a body and of all members of an archive; what no handler takes has a fault and no html."""
    kind = name.rsplit(".", 1)[-1].lower()
    try:
        if kind in ("zip", "gz") and depth >= MAX_NESTING:
            yield name, "", "nested too deeply"
        elif kind == "zip":
            with zipfile.ZipFile(io.BytesIO(body)) as z:
                members = [m for m in z.infolist() if not m.is_dir()]
                if len(members) > MAX_MEMBERS or sum(m.file_size for m in members) > MAX_BYTES:
                    yield name, "", "archive too large"
                    return
                for m in members:
                    yield from unpacked(f"{name}!{m.filename}", z.read(m), handlers, depth + 1)
        elif kind == "gz":
            with gzip.GzipFile(fileobj=io.BytesIO(body)) as g:
                inner = g.read(MAX_BYTES + 1)
            if len(inner) > MAX_BYTES:
                yield name, "", "archive too large"
            else:
                yield from unpacked(name[:-3], inner, handlers, depth + 1)
        elif kind in handlers:
            yield name, handlers[kind](body), ""
        else:
            yield name, "", f"no handler for {kind}"
    except (OSError, zipfile.BadZipFile, EOFError) as e:
        yield name, "", f"unreadable: {type(e).__name__}"


def normalise(raw: DataFrame, handlers: dict[str, Callable[[bytes], str]] | None = None, name: str = "path", body: str = "content") -> DataFrame:
    """name, html, fault; one row a document, so an archive gives several."""
    use = handlers or HANDLERS

    def run(batches):
        for batch in batches:
            rows = [x for n, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for x in unpacked(n or "", b or b"", use)]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.string()) for i in range(3)], names=["name", "html", "fault"])

    return raw.select(name, body).mapInArrow(run, "name string, html string, fault string")


def read_bookmarks(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """A bookmark file's folders as topics and its links as seeds: (topic, parent, level), (topic, url, title)."""

    @F.udtf(returnType="kind string, topic string, parent string, level int, url string, title string")
    class Folders:
        def eval(self, text: str):
            stack, pending = ["ROOT"], None
            for m in re.finditer(r"<h3[^>]*>(.*?)</h3>|<dl[^>]*>|</dl>|<a href=\"([^\"]*)\"[^>]*>(.*?)</a>", text or "", re.I | re.S):
                tag = m[0][:4].lower()
                if m[1] is not None:
                    pending = (stack[-1] + "/" if stack[-1] != "ROOT" else "") + html.unescape(m[1]).strip()
                    yield "topic", pending, stack[-1], pending.count("/") + 1, None, None
                elif tag == "<dl>" or tag.startswith("<dl"):
                    stack.append(pending or stack[-1])
                    pending = None
                elif tag == "</dl":
                    if len(stack) > 1:
                        stack.pop()
                else:
                    yield "seed", stack[-1], None, None, m[2], html.unescape(m[3]).strip()

    spark.udtf.register("bookmark_folders", Folders)
    files = spark.read.text(path, wholetext=True)
    files.createOrReplaceTempView("bookmark_files")
    rows = spark.sql("SELECT f.* FROM bookmark_files, LATERAL bookmark_folders(value) f")
    return rows.where("kind = 'topic'").select("topic", "parent", "level").distinct(), rows.where("kind = 'seed'").select("topic", "url", "title")
