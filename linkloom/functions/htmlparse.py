"""Robust reading of pages as a stream of events: headings, links, words and what stands around links."""

from __future__ import annotations

import html as htmllib
import re
from collections.abc import Iterator
from urllib.parse import urljoin

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EVENT = re.compile(r"<!--.*?-->|<(script|style)\b.*?</\1\s*>|<(/?)([a-zA-Z][a-zA-Z0-9]*)([^>]*)>|([^<]+)", re.S | re.I)
ATTR = re.compile(r"([a-zA-Z-]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))")
WORD = re.compile(r"[^\W\d_]+")
SCHEMA = "src long, ord int, target string, anchor string, nofollow boolean, context array<string>, headings array<string>"


def read_links(html: str, url: str, near: int = 5, n_headings: int = 2) -> list[tuple]:
    """(ord, target, anchor, nofollow, context, headings) of each link.

    Context: up to ``near`` words on either side that stand in no anchor.  Headings: the last ``n_headings`` that began before the link.
    """
    words: list[tuple[str, int]] = []  # word, number of the anchor it stands in or -1
    found: list[list] = []
    headings: list[str] = []
    anchor, heading, base = -1, None, url
    for m in EVENT.finditer(html or ""):
        tag, text = (m.group(3) or "").lower(), m.group(5)
        if tag:
            attrs = {k.lower(): a or b or c for k, a, b, c in ATTR.findall(m.group(4) or "")}
            if tag == "base" and attrs.get("href"):
                base = urljoin(url, attrs["href"])
            elif tag == "a":
                if m.group(2):
                    anchor = -1
                elif "href" in attrs:
                    anchor = len(found)
                    found.append([anchor, urljoin(base, htmllib.unescape(attrs["href"])), [], "nofollow" in (attrs.get("rel") or "").lower(), len(words), headings[-n_headings:]])
            elif re.fullmatch("h[1-6]", tag):
                heading = None if m.group(2) else []
                if heading is not None:
                    headings.append("")
        elif text:
            text = htmllib.unescape(text)
            if heading is not None:
                heading.append(text)
                headings[-1] = " ".join(" ".join(heading).split())
            if anchor >= 0:
                found[anchor][2].append(text)
            words += [(w.lower(), anchor) for w in WORD.findall(text)]
    out = []
    for no, target, text, nofollow, at, heads in found:
        end = at
        while end < len(words) and words[end][1] == no:
            end += 1
        before = [w for w, a in words[max(0, at - near) : at] if a < 0]
        after = [w for w, a in words[end : end + near] if a < 0]
        out.append((no, target, " ".join(" ".join(text).split()), nofollow, before + after, heads))
    return out


def links_in_context(pages: DataFrame, near: int = 5, n_headings: int = 2) -> DataFrame:
    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = [(i, *x) for i, u, h in zip(f["page_id"], f["url"], f["html"]) for x in read_links(h, u, near, n_headings)]
            yield pd.DataFrame(rows, columns=["src", "ord", "target", "anchor", "nofollow", "context", "headings"])

    return pages.select("page_id", "url", "html").where(F.col("html").isNotNull()).mapInPandas(run, SCHEMA)
