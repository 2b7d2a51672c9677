"""Main text of a page: the maximum-scoring run of its words and tags."""

from __future__ import annotations

import html as entities
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.llm.common import TEXT, table

#: Markup: comments, declarations, raw-text elements whole, tags; the rest is text. An unclosed one runs to the end.
MARKUP = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(?P<data>.*?)(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)"
    r"|<(?P<raw>script|style|noscript|template|textarea|title|iframe|svg|math|select|object)\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*(?:/>|>.*?(?:</(?P=raw)\s*>|\Z))"
    r"|<(?P<end>/?)(?P<name>[a-zA-Z][a-zA-Z0-9:-]*)(?P<attrs>(?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)",
    re.S | re.I,
)
ATTRIBUTE = re.compile(r"([^\s\"'<>/=]+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?")

# Element names of HTML and the words that name the parts of a page around its article.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset(
    "a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark meter output q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split()
)
OUTSIDE = frozenset("nav header footer aside form menu button dialog fieldset select input".split())
NAMED = frozenset(
    "nav navbar navigation menu menubar header masthead footer sidebar side aside notice notices alert ad ads adv advert adverts advertisement advertising banner promo promotion sponsor sponsored"
    " comment comments commentlist reply replies respond discussion disqus cookie cookies consent gdpr breadcrumb breadcrumbs share sharing social related recommended widget widgets popup modal overlay"
    " subscribe subscription newsletter signup login search form toolbar pagination pager tags tagcloud copyright skip hidden".split()
)
ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert alertdialog toolbar".split())
PROSE = frozenset("p h1 h2 h3 h4 h5 h6 br li ul ol blockquote pre dl dt dd hr figcaption figure".split())
#: Elements that open the article; they also end a part of the page left open before them.
CORE = frozenset(("article", "main"))


def named_part(name: str, attrs: str) -> bool:
    """Whether an element is called one of the parts around an article, by its name, role, class or id."""
    if name in OUTSIDE:
        return True
    if name in CORE or name in ("body", "html") or not attrs:
        return False
    for kind, value in ATTRIBUTE.findall(attrs):
        kind, value = kind.lower(), value.strip("\"'").lower()
        if kind == "role" and value in ROLES or kind in ("class", "id") and any(NAMED.issuperset(re.split(r"[_\-:]+", name)) for name in value.split()):
            return True
    return False


def invisible(attrs: str) -> bool:
    """Whether an element's own attributes keep it from being shown."""
    for kind, value in ATTRIBUTE.findall(attrs) if attrs else ():
        kind, value = kind.lower(), value.strip("\"'").lower()
        if kind == "hidden" or kind == "aria-hidden" and value == "true" or kind == "style" and re.search(r"display\s*:\s*none", value):
            return True
    return False


class Open:
    """Open elements. The last one of a name is found at once, so markup without order costs no more than its length."""

    def __init__(self):
        self.stack: list[tuple[str, str]] = []
        self.by_name: dict[str, list[int]] = {}
        self.kinds = {"part": [], "core": [], "link": [], "prose": [], "unseen": []}

    def push(self, name: str, kind: str) -> None:
        self.by_name.setdefault(name, []).append(len(self.stack))
        if kind:
            self.kinds[kind].append(len(self.stack))
        self.stack.append((name, kind))

    def close(self, to: int) -> None:
        while len(self.stack) > to:
            name, kind = self.stack.pop()
            self.by_name[name].pop()
            if kind:
                self.kinds[kind].pop()

    def end(self, name: str) -> None:
        if self.by_name.get(name):
            self.close(self.by_name[name][-1])

    def inside(self, kind: str) -> bool:
        return bool(self.kinds[kind])


class Token:
    """Text or a tag. part, core, link, prose: whether it stands in a part around an article, an article element, a link, a paragraph or the like."""

    __slots__ = ("block", "core", "link", "part", "prose", "tag", "text", "words")

    def __init__(self, tag: str, text: str, opened: Open, block: int):
        self.tag, self.text, self.block = tag, text, block
        self.words = len(text.split()) if text else 0
        self.part, self.core, self.link, self.prose = (opened.inside(k) for k in ("part", "core", "link", "prose"))


def tokens(page: str) -> list[Token]:
    """A page's visible text and tags, in order. Text between two tags that break lines is one block."""
    out: list[Token] = []
    opened = Open()
    at = block = 0

    def add(tag: str, text: str = "") -> None:
        if not opened.inside("unseen"):
            out.append(Token(tag, text, opened, block))

    for m in MARKUP.finditer(page):
        if m.start() > at:
            add("", page[at : m.start()])
        at = m.end()
        name = (m["name"] or "").lower()
        if m["data"] is not None:
            add("", entities.escape(m["data"]))
        if not name:
            continue
        block += name not in INLINE
        if m["end"]:
            add("/" + name)
            opened.end(name)
            continue
        if name in CORE and opened.inside("part"):
            opened.close(opened.kinds["part"][0])
        kind = "unseen" if invisible(m["attrs"]) else "part" if named_part(name, m["attrs"]) else "core" if name in CORE else "link" if name == "a" else "prose" if name in PROSE else ""
        if name not in VOID and not m["attrs"].rstrip().endswith("/"):
            opened.push(name, kind)
        add(name)
    if at < len(page):
        add("", page[at:])
    return out


def features(rows: list[Token]) -> list[list[tuple[str, float]]]:
    """What each token is scored by: weights' names and values. A word tells of its place, a tag of its name.

    A word beside an article element counts as such by the share of all words that stand in
    those elements: beside a small one it says little, beside the bulk of the page much.
    """
    total = sum(t.words for t in rows if not t.part)
    core = sum(t.words for t in rows if t.core and not t.part) / total if total else 0.0
    in_block: Counter = Counter()
    linked: Counter = Counter()
    for t in rows:
        in_block[t.block] += t.words
        linked[t.block] += t.words * t.link
    out = []
    for t in rows:
        if t.tag:
            bare = t.tag.lstrip("/")
            kind = "core" if bare in CORE else "inline" if bare in INLINE else "text" if bare in PROSE else "frame"
            out.append([("tag in part" if t.part else f"{kind} tag", 1.0)])
            continue
        n = float(t.words)
        found = [("word", n)]
        if t.part:
            found.append(("in part", n))
        elif t.core:
            found.append(("in core", n))
        elif core:
            found.append(("beside core", n * core))
        if not t.prose:
            found.append(("bare", n))
        if linked[t.block] * 2 >= in_block[t.block] > 0:
            found.append(("mostly links", n))
        out.append(found)
    return out


def labelled_pages() -> list[tuple[list[Token], list[bool]]]:
    """Labelled pages: tokens, and for each whether it is text of the article. Common layouts, the article between two private marks."""
    words = "some plain words of an article that runs on for a while and says what it has to say to those who read it".split()
    para = lambda k, n: " ".join(words[(k + i) % len(words)] for i in range(n))
    links = lambda k: "".join(f'<li><a href="/{i}">{words[(i + k) % len(words)]}</a></li>' for i in range(4 + k % 5))
    out = []
    for k in range(120):
        body = f"<h1>{para(k, 3 + k % 6)}</h1>" + "".join(
            f"<p>{para(k + i, 3 + (7 * i + k) % 40)} <b>{words[i]}</b> {para(i, 6)} <a href='/x'>{words[k % 9]}</a></p>" + (f"<h2>{para(i, 4)}</h2>" if i % 3 == 2 else "") for i in range(2 + k % 6)
        )
        if k % 4 == 1:
            body += f"<ul><li>{para(k, 9)}</li><li>{para(k + 1, 7)}</li></ul><blockquote>{para(k, 20)}</blockquote>"
        if k % 5 == 2:
            body += f"\x03<aside><p>{para(k, 12)}</p></aside><form><label>{para(k, 2)}</label></form>\x02<p>{para(k, 25)}</p>"
        if k % 7 == 3:
            body += f"\x03<div class='{('notice', 'ad', 'share-buttons')[k % 3]}'>{para(k, 10)}</div>\x02<p>{para(k + 3, 30)}</p>"
        if k % 9 == 4:
            body = f"{para(k, 18)}<br><br>{para(k + 2, 40)}<br>{para(k + 5, 12 + k % 9)}"
        elif k % 2:  # short paragraphs at either end
            body = f"<h2>{para(k, 1)}</h2>" * (k % 4 // 2) + body + f"<p>{para(k, 1)}</p>" * (1 + k % 3)
        telling = k % 3
        before = f"<nav><ul>{links(k)}</ul></nav>" if telling else f"<div><ul>{links(k)}</ul></div>"
        before += f"<div class='ad'>{para(2, 8)}</div>" if telling else f"<div>{para(2, 2 + k % 11)}</div>"
        if k % 6 == 5:
            before = f"<header><h1>{para(k, 3)}</h1>{before}</header><table><tr><td><a href='/'>{words[k % 9]}</a></td></tr></table>"
        after = f"<section class='comments'><p>{para(k, 14)}</p><p>{para(k, 22)}</p></section><footer>{para(1, 9 + k % 12)}</footer>" if telling else f"<div><div><a href='/n'>{words[3]}</a></div><div>{para(k, 3 + k % 19)}</div></div>"
        wrap = (("<article>", "</article>"), ("<main><div>", "</div></main>"), ("<div class='content'>", "</div>"), ("<div>", "</div>"))[k % 4 if telling else 2 + k % 2]
        if k % 8 == 6:
            after += f"<div><article><p>{para(k, 4)}</p></article></div>" if wrap[0].startswith("<div") else f"<div><p>{para(k, 6)}</p></div>"
        if telling and k % 4 < 2 and k % 5 < 3:  # prose beside an article element, in nothing that tells
            after = f"<div><p>{para(k, 12 + k % 25)}</p></div>" + after
        inside, rows, gold = False, [], []
        for t in tokens(f"<html><body>{before}{wrap[0]}\x02{body}\x03{wrap[1]}{after}</body></html>"):
            for piece in re.split("([\x02\x03])", t.text) if t.text else [""]:
                if piece in ("\x02", "\x03"):
                    inside = piece == "\x02"
                elif piece or not t.text:
                    copy = Token.__new__(Token)
                    for field in Token.__slots__:
                        setattr(copy, field, getattr(t, field))
                    copy.text, copy.words = piece, len(piece.split())
                    rows.append(copy)
                    gold.append(inside and copy.words > 0)
        out.append((rows, gold))
    return out


def scored(rows: list[Token], weights: dict[str, float]) -> list[float]:
    return [sum(weights.get(name, 0.0) * value for name, value in found) for found in features(rows)]


def learnt_weights(epochs: int = 20) -> dict[str, float]:
    """Weights under which the best run and its positive words are the labelled article: an averaged structured perceptron.

    Where a page comes out wrong, the features of the labelled span gain and those of the span
    found lose, and so do words taken for the article's or left out within the span. A word
    stays above 0 and a tag below, as the search asks for.
    """
    pages = [(rows, gold, features(rows)) for rows, gold in labelled_pages()]
    now = {"word": 1.0, "in part": -1.0, "core tag": -0.1, "inline tag": -0.1, "text tag": -0.1, "frame tag": -1.0, "tag in part": -0.1}
    total: Counter = Counter()
    for epoch in range(epochs):
        for rows, gold, found in pages:
            scores = [sum(now.get(n, 0.0) * v for n, v in f) for f in found]
            start, stop = best_run(scores)
            at = [i for i, g in enumerate(gold) if g]
            change: Counter = Counter()
            for span, sign in (((at[0], at[-1] + 1), 1.0), ((start, stop), -1.0)):
                if (start, stop) != (at[0], at[-1] + 1):
                    for i in range(*span):
                        for n, v in found[i]:
                            change[n] += sign * v
            for i in range(at[0], at[-1] + 1):
                if rows[i].words and gold[i] != (scores[i] > 0):
                    for n, v in found[i]:
                        change[n] += (1.0 if gold[i] else -1.0) * v
            size = max(map(abs, change.values()), default=0.0)
            for n, v in change.items():
                now[n] = now.get(n, 0.0) + 0.5 * v / size if size else now.get(n, 0.0)
            now = {n: max(v, 0.05) if n == "word" else min(v, -0.05) if "tag" in n else v for n, v in now.items()}
            if epoch >= epochs // 2:
                total.update(now)
    count = len(pages) * (epochs - epochs // 2)
    return {n: v / count for n, v in total.items()}


def best_run(scores: list[float]) -> tuple[int, int]:
    """The contiguous run of the greatest sum, found in one scan; of equal sums the first, longest. Empty if none is above 0."""
    best, run, start, found = 0.0, 0.0, 0, (0, 0)
    for i, s in enumerate(scores):
        if run < 0:
            run, start = 0.0, i
        run += s
        if run > best or run == best and best > 0 and found[0] == start:
            best, found = run, (start, i + 1)
    return found


def main_text(page: str, weights: dict[str, float], search: bool = True) -> str:
    """The blocks of the best run's words that score above 0, joined by blank lines; empty if there are none.

    ``search`` off takes the whole page for the run, to see what the search decides.
    """
    rows = tokens(page)
    scores = scored(rows, weights)
    start, stop = best_run(scores) if search else (0, len(rows))
    blocks: list[str] = []
    parts: list[str] = []

    def flush() -> None:
        text = " ".join(entities.unescape("".join(parts)).split())
        parts.clear()
        if text:
            blocks.append(text)

    for t, score in zip(rows[start:stop], scores[start:stop], strict=True):
        if t.tag.lstrip("/") == "br":
            parts.append(" ")
        elif t.tag:
            if t.tag.lstrip("/") not in INLINE:
                flush()
        elif score > 0 or not t.words and not t.part:
            parts.append(t.text)
    flush()
    return "\n\n".join(blocks)


def extracted(pages: DataFrame, keep: list[str], html_col: str = "html") -> DataFrame:
    """keep, text and n_chars of each whole page. Rows stay in their tasks.

    A null or empty page has the empty text; repeated pages come out alike; an empty table
    gives no rows; kept columns named text or n_chars give way.
    """
    keep = [c for c in keep if c.lower() not in ("text", "n_chars")]
    n, weights = len(keep), learnt_weights()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(h or "", weights) for h in batch.column(n).to_pylist()]
            cols = [pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], *cols], [*batch.schema.names[:n], "text", "n_chars"])

    rows = pages.select(*keep, F.col(html_col).alias(TEXT))
    kinds = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes[:n])
    return rows.mapInArrow(kernel, f"{kinds}, text string, n_chars bigint")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extracted(table(spark, sf_dir, "pages"), ["page_id", "url"])
