"""Main text of web pages by tag-path ratios.

Text length, punctuation and link text are summed per root-to-leaf path of block tags, smoothed over parent
paths, fused into one score and thresholded; kept paths give the blocks in page order. Null or empty
html gives an empty text; broken markup never raises; equal pages give equal results.
"""
import html as entities
import re
from collections import defaultdict

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# fixed values: HTML element names
SKIP = set("script style head title noscript template nav header footer aside form button select textarea iframe svg canvas object dialog menu label input figure".split()) - {"figure"}
INLINE = set("a abbr b bdi bdo big cite code data del dfn em font i ins kbd mark q s samp small span strike strong sub sup time tt u var wbr br img".split())
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
CLOSES = {"p": {"p"}, "li": {"li", "p"}, "dd": {"dd", "dt", "p"}, "dt": {"dd", "dt", "p"}, "tr": {"tr", "td", "th", "p"}, "td": {"td", "th", "p"}, "th": {"td", "th", "p"}}
NOISE = re.compile(r"(?:ads?|advert\w*|banner|sponsor\w*|promo\w*|sidebar|side|menu|nav\w*|footer|header|breadcrumb\w*|cookies?|consent|notice|popup|modal|share|social|related|comments?|disqus|reply|replies|newsletter|subscribe|toolbar|widget)", re.I)
WHOLE = {"html", "body", "main", "article"}  # never noise by class
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<![^>]*>|<\?[^>]*>|<(/?)([A-Za-z][\w:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S)
RAW = {t: re.compile(rf"</{t}\s*>", re.I) for t in ("script", "style", "textarea", "title", "noscript", "iframe")}
ATTR = re.compile(r"""([^\s"'>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
PUNCT = re.compile(r"[.,;:!?…]")
FLOOR = 0.12  # share of the best path's fused score that a path must reach


def blocks(page: str):
    """[(path, text, link_chars)] in page order, without anything under skipped elements or noise classes."""
    out, stack, buf, link = [], [], [], 0  # stack: (tag, skipped)
    skipped = lambda: bool(stack) and stack[-1][1]

    def flush():
        nonlocal buf, link
        t = " ".join(entities.unescape("".join(buf)).split())
        if t:
            out.append((tuple(x for x, _ in stack if x not in INLINE), t, link))
        buf, link = [], 0

    def say(s):
        nonlocal link
        if not skipped():
            buf.append(s)
            if any(t == "a" for t, _ in stack):
                link += len(s.strip())

    at = 0
    while m := TOKEN.search(page, at):
        say(page[at:m.start()])
        at, tag = m.end(), (m[2] or "").lower()
        if not tag:
            continue
        if m[1]:
            if tag in INLINE and any(t == tag for t, _ in stack):
                k = max(i for i, (t, _) in enumerate(stack) if t == tag)
                if all(t in INLINE for t, _ in stack[k:]):
                    del stack[k:]
            elif tag not in INLINE and any(t == tag for t, _ in stack):
                flush()
                del stack[max(i for i, (t, _) in enumerate(stack) if t == tag):]
            continue
        if tag == "br":
            say(" ")
            continue
        if tag not in INLINE:
            flush()
            shut = CLOSES.get(tag, {"p"} if tag not in VOID else set())
            while stack and (stack[-1][0] in INLINE or stack[-1][0] in shut):
                if stack[-1][0] in INLINE and not any(t in shut for t, _ in stack):
                    break
                stack.pop()
        if tag in VOID or m[3].endswith("/"):
            continue
        attrs = {a[0].lower(): a[1] or a[2] or a[3] for a in reversed(ATTR.findall(m[3]))}  # the first of a name counts
        marks = " ".join(attrs.get(x, "") for x in ("class", "id", "role")).split()
        off = skipped() or tag in SKIP or "hidden" in attrs or tag not in WHOLE and any(NOISE.fullmatch(x) for x in marks)
        if tag in RAW:
            end = RAW[tag].search(page, at)
            at = end.end() if end else len(page)
            continue
        stack.append((tag, off))
    say(page[at:])
    flush()
    return out


def extract(page: str | None) -> str:
    found = blocks(page or "")
    if not found:
        return ""
    chars, punct, links, count = (defaultdict(float) for _ in range(4))
    for path, t, link in found:
        chars[path] += len(t)
        punct[path] += len(PUNCT.findall(t))
        links[path] += link
        count[path] += 1
    plain = {p: max(chars[p] - links[p], 0.0) for p in chars}
    raw = {p: (plain[p] / count[p]) * (1 + punct[p] / count[p]) * (plain[p] / max(chars[p], 1)) for p in chars}
    # smoothing: a path shares the best score below its parent element, so headings follow their article
    under = defaultdict(float)
    for p, x in raw.items():
        under[p[:-1]] = max(under[p[:-1]], x)
    for p in list(under):
        for k in range(len(p)):  # nested lists and quotes inside the content element
            if any(t in ("article", "main") for t in p[:k]):
                under[p[:k]] = max(under[p[:k]], under[p])
    inside = lambda p: max([under[p[:k]] for k in range(1, len(p)) if "article" in p[:k] or "main" in p[:k]], default=0.0)
    score = {p: max(0.5 * raw[p] + 0.5 * under[p[:-1]], 0.5 * inside(p)) for p in raw}
    best = max(score.values())
    return "\n\n".join(t for p, t, _ in found if score[p] >= FLOOR * best and (plain[p] > 0 or "article" in p or "main" in p))


def op4_tag_path_extract(spark, sf_dir):
    @F.pandas_udf("string")
    def f(s: pd.Series) -> pd.Series:
        return s.map(extract)

    p = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", f("html").alias("text"))
    return p.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))
