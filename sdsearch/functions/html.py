"""The tree of a page's tags."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame

_TAG = re.compile(r"<(/?)([A-Za-z][A-Za-z0-9]*)[^>]*?(/?)>")
#: Elements of HTML without content (fixed values).
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}


def tag_tree(html: str | None) -> list[tuple[int, str, int, str | None, int]]:
    """(node, tag, parent, parent's tag, depth) of each opening tag in order; a closing tag closes up to its like."""
    out, open_ = [], []
    for close, name, empty in _TAG.findall(html or ""):
        name = name.lower()
        if close:
            if any(t == name for _, t in open_):
                while open_.pop()[1] != name:
                    pass
            continue
        node = len(out)
        out.append((node, name, open_[-1][0] if open_ else -1, open_[-1][1] if open_ else None, len(open_)))
        if not empty and name not in VOID:
            open_.append((node, name))
    return out


def page_edges(pages: DataFrame) -> DataFrame:
    """gid, node, tag, parent, parent_tag, depth of rows (gid, html), in Arrow batches."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = [(gid, *t) for gid, html in zip(b["gid"], b["html"], strict=True) for t in tag_tree(html)]
            yield pd.DataFrame(rows, columns=["gid", "node", "tag", "parent", "parent_tag", "depth"])

    return pages.select("gid", "html").mapInPandas(run, "gid long, node long, tag string, parent long, parent_tag string, depth int")
