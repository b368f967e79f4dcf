"""A custom source of tree documents: a folder of HTML files as rows of root paths; and the parser that both it and the table function use."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.functions import udtf

VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}


def root_paths(html: str) -> Iterator[str]:
    """The root path of each element, in order; closing tags pop to their last opening one or are ignored."""
    import re

    stack: list[str] = []
    for tag in re.findall(r"<(/?[a-zA-Z][a-zA-Z0-9]*)", html or ""):
        tag = tag.lower()
        if tag[0] == "/":
            if tag[1:] in stack:
                at = len(stack) - 1 - stack[::-1].index(tag[1:])
                del stack[at:]
            continue
        yield "/".join([*stack, tag])
        if tag not in VOID:
            stack.append(tag)


def shred_udtf():
    @udtf(returnType="path string")
    class Shred:
        def eval(self, html: str):
            for p in root_paths(html):
                yield (p,)

    return Shred


class _File(InputPartition):
    def __init__(self, path: str) -> None:
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, folder: str) -> None:
        self.folder = folder

    def partitions(self):
        return [_File(os.path.join(self.folder, f)) for f in sorted(os.listdir(self.folder)) if f.endswith((".html", ".htm"))]

    def read(self, partition):
        with open(partition.path, encoding="utf-8", errors="replace") as f:
            for i, p in enumerate(root_paths(f.read())):
                yield (os.path.basename(partition.path), i, p)


class PageFolder(DataSource):
    """``spark.read.format("page_folder").load(folder)``: doc_key, node_id, path. For folders that all executors can open."""

    @classmethod
    def name(cls) -> str:
        return "page_folder"

    def schema(self) -> str:
        return "doc_key string, node_id int, path string"

    def reader(self, schema):
        return _Reader(self.options["path"])
