"""Main text of HTML pages: flat blocks, neighbour features, and a decision tree fitted to a small labelled table."""

from __future__ import annotations

import html
import re
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.llm.html_labels import LABELLED_PAGES

#: HTML element names by role.
BLOCK_TAGS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer "
    "form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre search "
    "section summary table tbody td tfoot th thead title tr ul".split()
)
SKIPPED_TAGS = frozenset("script style noscript template head title svg math iframe object canvas audio video select textarea button datalist".split())
RAW_TAGS = frozenset("script style title textarea iframe noscript".split())
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
FRAME_TAGS = frozenset("nav aside form footer menu dialog search".split())
FRAME_ROLES = frozenset("navigation banner contentinfo complementary search alert alertdialog dialog menu menubar toolbar form".split())
FRAME_NAMES = frozenset(
    "ad ads adv advert adverts advertisement advertising banner breadcrumb breadcrumbs captcha comment comments consent contact "
    "cookie cookies copyright disclaimer disqus footer gdpr legal login masthead menu modal nav navbar navigation newsletter "
    "notice notices notification overlay pager pagination popup promo promotion related recommend recommended replies reply "
    "respond search share sharing sidebar side signup skip social sponsor sponsored subscribe tags toc toolbar topbar widget".split()
)
#: Parts of a name that say where or how, not what; a name of one of these and FRAME_NAMES is still a frame's.
SIDE_NAMES = frozenset(
    "area bar block bottom box column container content form global inner item items left link links list main nav outer page panel "
    "post posts primary right secondary section site text title top widgets wrap wrapper".split()
)
#: Words of notices, in any element.
NOTICE_WORDS = frozenset(
    "accept advertisement agree consent cookie cookies copyright gdpr imprint login newsletter privacy reserved rights sponsored subscribe subscription terms unsubscribe".split()
)
BODY_TAGS = frozenset("article main".split())
BODY_NAMES = frozenset("article articlebody content entry main post story".split())

#: What may lie in a head; any other start tag ends one whose end tag is left out.
HEAD_TAGS = frozenset("head html title base basefont bgsound link meta noframes noscript script style template".split())
#: Blocks that belong to an unclosed select or datalist; any other ends it.
LIST_TAGS = frozenset("optgroup option hr legend".split())

_TAG = re.compile(r"""<(/?)([a-zA-Z][^\s/>]*+)((?:[^>"']|"[^"]*"|'[^']*')*+)>""")
_LOOSE_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>")
_ATTRIBUTE = re.compile(r"""(class|id|role|hidden|style|data-keep)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""", re.I)
_WORDS = re.compile(r"[a-z0-9]+")
_LETTERS = re.compile(r"[a-z]+")
#: What holds inside an element: part of the page's frame by tag or role, by a name, of its body, labelled main text.
_FRAME, _BODY, _KEEP, _NAMED = 1, 2, 4, 8

FEATURES = (
    "words", "links", "words_before", "links_before", "words_after", "links_after",
    "in_frame", "named", "in_body", "body_elsewhere", "heading", "notice_words",
)


def _frame_name(token: str, in_body: bool) -> bool:
    """Whether one class or id names a part of the frame: such a word, alone or with words of place around it. What
    merely contains one ("has-sidebar", "comments-open", "share-prices") says something else."""
    words = _WORDS.findall(token)
    core = [w for w in words if w in FRAME_NAMES or w == "header" and not in_body]
    return bool(core) and all(w in FRAME_NAMES or w in SIDE_NAMES or w == "header" or w.isdigit() for w in words)


def _marks(name: str, attributes: str, in_body: bool) -> int:
    """What an element says about its inside. Names on a whole page or article describe the page, not a part of it."""
    marks = _FRAME if name in FRAME_TAGS or name == "header" and not in_body else _BODY if name in BODY_TAGS else 0
    if not attributes:
        return marks
    for m in _ATTRIBUTE.finditer(attributes):
        key, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
        if key == "data-keep":
            marks |= _KEEP
        elif key == "hidden" or key == "style" and re.search(r"display\s*:\s*none", value):
            marks |= _FRAME
        elif key == "role":
            marks |= _FRAME if value in FRAME_ROLES else _BODY if value in ("main", "article") else 0
        elif key in ("class", "id") and name not in ("html", "body") and name not in BODY_TAGS:
            tokens = value.split()
            if any(_frame_name(t, in_body) for t in tokens):
                marks |= _NAMED
            elif not BODY_NAMES.isdisjoint(tokens):
                marks |= _BODY
    return marks


def text_blocks(page: str) -> list[tuple[str, int, int, int, bool]]:
    """The blocks of a page in order: (text, words, words in links, marks, heading)."""
    blocks: list[tuple[str, int, int, int, bool]] = []
    stack: list[tuple[str, int]] = []  # open elements with the marks that hold inside
    runs: list[tuple[str, bool]] = []
    paired: dict[str, set[int]] = {}  # by name, where elements with an end tag start
    has_end = in_head = False
    linked, heading, skipping, skip_name, at, end = False, False, 0, "", 0, len(page)

    def close():
        nonlocal runs
        if runs:
            text = " ".join("".join(r for r, _ in runs).split())
            if text:
                in_links = sum(len(r.split()) for r, link in runs if link)
                words = len(text.split())
                blocks.append((text, words, min(words, in_links), stack[-1][1] if stack else 0, heading))
            runs = []

    def ended(name, start):
        """Whether the element that starts there has an end tag of its own; one pass over the page for each name."""
        if name not in paired:
            paired[name], started = set(), []
            for m in re.finditer(rf"<(/?){name}(?=[\s/>])[^>]*>", page, re.I):
                if not m[1] and not m[0].endswith("/>"):
                    started.append(m.start())
                elif m[1] and started:
                    paired[name].add(started.pop())
        return start in paired[name]

    while at < end:
        tag = page.find("<", at)
        if tag < 0:
            tag = end
        if tag > at and not skipping:
            runs.append((html.unescape(page[at:tag]), linked))
        if tag >= end:
            break
        if page.startswith("<!--", tag):
            stop = page.find("-->", tag + 4)
            at = end if stop < 0 else stop + 3
            continue
        if page.startswith(("<!", "<?"), tag):
            stop = page.find(">", tag)
            at = end if stop < 0 else stop + 1
            continue
        m = _TAG.match(page, tag) or _LOOSE_TAG.match(page, tag)
        if m is None:
            if re.match(r"</?[a-zA-Z]", page[tag : tag + 3]):
                break  # the page ends inside a tag
            if page.startswith("</", tag):
                stop = page.find(">", tag)
                at = end if stop < 0 else stop + 1
            else:
                if not skipping:
                    runs.append(("<", linked))
                at = tag + 1
            continue
        at = m.end()
        closing, name, attributes = m[1] == "/", m[2].lower(), m[3]
        if not closing and name in RAW_TAGS:
            stop = re.compile(rf"</{re.escape(name)}\b", re.I).search(page, at)
            if stop is None:
                break
            at = page.find(">", stop.end()) + 1 or end
            if name == "title":
                close()
            continue
        if skipping:
            if skip_name == "head" and name == "template" and not closing and ended(name, tag):
                skipping, skip_name, in_head, has_end = 1, name, True, True
                continue
            if skip_name == "head":
                over = name not in HEAD_TAGS and (not closing or name == "body")
            else:
                over = not has_end and name in BLOCK_TAGS and not (name in LIST_TAGS and skip_name in ("select", "datalist"))
            if not over:
                if name == skip_name:
                    skipping += -1 if closing else 0 if attributes.endswith("/") else 1
                    if not skipping and in_head and name != "head":
                        skipping, skip_name = 1, "head"
                continue
            skipping = 0
        if not closing and name in SKIPPED_TAGS:
            if not attributes.endswith("/"):
                skipping, skip_name, in_head, has_end = 1, name, False, ended(name, tag)
            continue
        if name == "br":
            runs.append((" ", linked))
            continue
        if name == "a":
            linked = not closing
            continue
        if name in BLOCK_TAGS:
            close()
            heading = not closing and len(name) == 2 and name[0] == "h" and name[1].isdigit()
            linked = linked and not closing
        if name in VOID_TAGS:
            continue
        if closing:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    del stack[i:]
                    break
        elif name in BLOCK_TAGS:
            while stack and (stack[-1][0] == "p" or stack[-1][0] == name and name in ("li", "td", "th", "tr", "dt", "dd")):
                stack.pop()  # their end tags may be left out
            held = stack[-1][1] if stack else 0
            own = _marks(name, attributes, bool(held & _BODY))
            if name in BODY_TAGS and not held & _FRAME:
                held &= ~_NAMED  # an article is no part of what a name outside it says
            stack.append((name, held | own))
    close()
    return blocks


def block_features(blocks) -> list[tuple[float, ...]]:
    """``FEATURES`` of every block; beyond the ends of a page words and links are -1."""
    flat = [(-1.0, -1.0), *[(float(w), links / w) for _, w, links, _, _ in blocks], (-1.0, -1.0)]
    has_body = any(b[3] & _BODY and not b[3] & _FRAME for b in blocks)
    rows = []
    for i, (text, words, _, marks, heading) in enumerate(blocks):
        flags = (marks & _FRAME, marks & _NAMED, marks & _BODY, has_body and not marks & _BODY, heading)
        # an article may speak of terms and cookies; a notice is short, outside of it, and has two such words or more
        said = _LETTERS.findall(text.lower()) if words <= 60 and not marks & _BODY else ()
        notices = sum((w in NOTICE_WORDS) + (w == "copyright") for w in said) + 2 * ("\u00a9" in text)
        rows.append((*flat[i + 1], *flat[i], *flat[i + 2], *[float(bool(f)) for f in flags], notices / words if notices > 1 else 0.0))
    return rows


def fit_tree(rows, labels, depth: int = 8):
    """A binary decision tree by least Gini impurity: a label, or (feature, threshold, tree at most, tree above)."""
    n, ones = len(labels), sum(labels)
    if depth == 0 or ones in (0, n):
        return int(2 * ones >= n)
    best = None
    for f in range(len(rows[0])):
        order = sorted(range(n), key=lambda i: rows[i][f])
        left = 0
        for k in range(1, n):
            left += labels[order[k - 1]]
            low, high = rows[order[k - 1]][f], rows[order[k]][f]
            if low == high:
                continue
            right = ones - left
            cost = left * (k - left) / k + right * (n - k - right) / (n - k)
            if best is None or cost < best[0] - 1e-9:
                best = (cost, f, (low + high) / 2)
    if best is None:
        return int(2 * ones >= n)
    _, f, threshold = best
    sides = [[i for i in range(n) if (rows[i][f] > threshold) == above] for above in (False, True)]
    return (f, threshold, *[fit_tree([rows[i] for i in side], [labels[i] for i in side], depth - 1) for side in sides])


def classify(tree, row) -> int:
    while not isinstance(tree, int):
        tree = tree[3] if row[tree[0]] > tree[1] else tree[2]
    return tree


@lru_cache(maxsize=1)
def default_tree():
    """The tree of the labelled pages in ``html_labels``, some hundred blocks; the same everywhere."""
    rows, labels = [], []
    for page in LABELLED_PAGES:
        blocks = text_blocks(page)
        rows += block_features(blocks)
        labels += [int(bool(b[3] & _KEEP)) for b in blocks]
    return fit_tree(rows, labels)


def main_text(page: str, tree=None) -> str:
    tree = default_tree() if tree is None else tree
    blocks = text_blocks(page)
    return "\n".join(b[0] for b, row in zip(blocks, block_features(blocks)) if classify(tree, row))


def extract_pages(df: DataFrame, html_col: str = "html", out: str = "text") -> DataFrame:
    """``df`` with the main text of ``html_col`` as ``out``.

    Blocks are the stretches between block-level tags, their white space reduced to single blanks; the kept ones
    are joined by one line break in page order, however many or long. A null or empty page gives an empty text.
    Unclosed, crossed or cut-off tags end where the next block or the page ends. Markup comments are passed over, and
    so are reader comments, inside the article as well, where an element or a name tells them apart. Rows, repeated
    ones too, and other columns stay; an older column named ``out`` is replaced. No shuffle.
    """
    tree = default_tree()

    @F.arrow_udf("string")
    def extract(pages: pa.Array) -> pa.Array:
        return pa.array([main_text(p or "", tree) for p in pages.to_pylist()], pa.string())

    return df.withColumn(out, extract(F.col(f"`{html_col}`").cast("string")))
