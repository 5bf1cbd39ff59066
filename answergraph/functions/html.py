"""Element rows of HTML pages, by the standard library's tolerant parser."""

from __future__ import annotations

import re
from html.parser import HTMLParser

from pyspark.sql import Column
from pyspark.sql import functions as F

SCHEMA = "array<struct<pre:int,last_pre:int,ord:int,parent:int,tag:string,anc:array<int>,own_text:string,words:array<string>>>"
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())


class Outline(HTMLParser):
    """Preorder numbers, last numbers inside, sibling places and ancestors; an unclosed paragraph ends at the next."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.rows, self.stack, self.children = [], [], []

    def handle_starttag(self, tag, attrs):
        if tag in ("p", "li") and tag in (open_tags := [self.rows[i]["tag"] for i in self.stack]):
            if tag == "p" or not {"ul", "ol"} & set(open_tags[len(open_tags) - 1 - open_tags[::-1].index(tag):]):
                self.handle_endtag(tag)
        pre = len(self.rows)
        self.rows.append({
            "pre": pre, "last_pre": pre, "ord": self.children[-1] if self.children else 0, "parent": self.stack[-1] if self.stack else None,
            "tag": tag, "anc": list(self.stack), "own_text": "", "words": [],
        })
        if self.children:
            self.children[-1] += 1
        if tag not in VOID:
            self.stack.append(pre)
            self.children.append(0)

    def handle_endtag(self, tag):
        if any(self.rows[i]["tag"] == tag for i in self.stack):
            while self.stack:
                at = self.stack.pop()
                self.children.pop()
                self.rows[at]["last_pre"] = len(self.rows) - 1
                if self.rows[at]["tag"] == tag:
                    break

    def handle_data(self, data):
        if self.stack:
            self.rows[self.stack[-1]]["own_text"] += data

    def finish(self):
        self.close()
        for at in self.stack:
            self.rows[at]["last_pre"] = len(self.rows) - 1
        for row in self.rows:
            row["words"] = sorted(set(re.findall(r"[^\W_]+", row["own_text"].lower())))
        return self.rows


def outline(page: str | None) -> list[dict]:
    parser = Outline()
    parser.feed(page or "")
    return parser.finish()


def html_nodes(page: str | Column) -> Column:
    """The element rows of a page.  (The schema is read where there is a session: not when a worker imports this module.)"""
    return F.pandas_udf(lambda pages: pages.map(outline), SCHEMA, F.PandasUDFType.SCALAR)(page)
