"""Main text of web pages by equivalence classes of template tokens.

A token is an element with its place: the path of structural elements above it. Tokens of a host's pages whose
occurrence vectors (how often in which page) are equal form a class. A class that most pages hold, once each, in the
same order and properly nested is part of the host's template; what varies between its tokens are slots. The slots
that hold articles are extracted, without the elements that never belong to an article.

Vectors are compared by a fingerprint that adds up over pages in any order, so a host may have any number of pages.
"""

from __future__ import annotations

import html as entities
import re
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable

#: Kinds of elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp noembed noframes".split())
INLINE = frozenset("a abbr b bdi bdo big cite code data del dfn em font i ins kbd label mark q rb rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img".split())
OUTSIDE = frozenset("nav footer aside form script style noscript template iframe object embed button select option textarea dialog svg canvas audio video menu head title input datalist fieldset noframes noembed xmp".split())
MAIN = frozenset(("article", "main"))
HINTS = frozenset("article main content post entry story body text".split())
#: Elements that hold a block of text rather than blocks.
LEAVES = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd pre blockquote address figcaption caption summary".split())
#: Words of class, id and role names that mark what is no article, those of them that mark nothing in an article, and
#: words that may stand beside them. A name with any other word (no-sidebar, ad-free, related-topics) marks nothing.
CLUTTER = frozenset("nav navbar navigation menu breadcrumb breadcrumbs header masthead footer sidebar aside complementary contentinfo banner notice notices cookie cookies consent gdpr alert popup modal ad ads adv advert adverts advertisement advertising adbox sponsor sponsored promo promotion comment comments disqus respond share sharing social related recommended subscribe newsletter signup login search form skip hidden".split())
HEADERS = frozenset("header masthead banner".split())
BESIDE = frozenset("site global main top bottom left right primary secondary bar box wrap wrapper container area list link links button buttons icon icons widget widgets inner outer".split())
PARTS_OF = frozenset("article articles entry entries page post posts section block panel item items".split())
#: Elements that an opening tag closes, if they are open within the same container.
ENDS_P = frozenset("address article aside blockquote details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SAME = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("tr", "td", "th", "thead", "tbody"), "tfoot": ("tr", "td", "th", "tbody")}
SCOPES = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("table",), "th": ("table",), "option": ("select",), "tbody": ("table",), "tfoot": ("table",)}

TAG = re.compile(r"""<!--.*?(?:-->|$)|<[!?][^>]*+(?:>|$)|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>""", re.S)
ATTRIBUTE = re.compile(r"""(?:^|\s)(class|id|role|hidden|aria-hidden)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
#: A token counts for a host's template if this part of its pages holds it; hosts of fewer pages have none.
SUPPORT, LEAST_PAGES = 0.5, 3
BROADCAST_ROWS = 200_000


def events(page: str):
    """('open', tag, attributes), ('close', tag, '') and ('text', characters, '') in order; comments are left out."""
    at = 0
    while m := TAG.search(page, at):
        if m.start() > at:
            yield "text", page[at : m.start()], ""
        at = m.end()
        if not (tag := m[2]):
            continue
        tag = tag.lower()
        if m[1]:
            yield "close", tag, ""
            continue
        attributes = m[3]
        yield "open", tag, attributes
        if tag in VOID or attributes.endswith("/") and tag not in RAW:
            if tag not in VOID:
                yield "close", tag, ""
            continue
        if tag in RAW:
            end = re.compile(f"</{re.escape(tag)}(?=[\\s/>])[^>]*>?", re.I).search(page, at)
            yield "raw", page[at : end.start() if end else len(page)], ""
            yield "close", tag, ""
            at = end.end() if end else len(page)
    if at < len(page):
        yield "text", page[at:], ""


def marks(attributes: str) -> tuple[str, str, bool]:
    """(class names, id and role, hidden?)."""
    kind, name, hidden = "", "", False
    if attributes:
        for m in ATTRIBUTE.finditer(attributes):
            value = (m[2] or "").strip("\"'")
            key = m[1].lower()
            if key == "class":
                kind = " ".join(value.split()).lower()
            elif key == "hidden" or key == "aria-hidden" and value == "true":
                hidden = key == "hidden" or hidden
            else:
                name += " " + value.lower()
    return kind, name.strip(), hidden


@lru_cache(100_000)
def marked(names: str, inside: bool) -> bool:
    """Whether one of the names, as a whole, says clutter; `inside` an article a header is none."""
    for name in names.split():
        parts = {w for w in (p.rstrip("0123456789") for p in re.split("[-_]", name)) if w}
        says = parts & CLUTTER
        if says <= HEADERS and (inside or parts & PARTS_OF):
            continue
        if says and parts <= CLUTTER | BESIDE | PARTS_OF:
            return True
    return False


def walk(page: str):
    """Blocks of text as (token path of the block's element, paths of the elements above it that mark clutter, path of the outermost
    main element above it, text), and the tokens met.

    A block ends at every start or end of a structural element. Tokens come as a list, in order of their start tags.
    The document and its body mark no clutter, nor does a form or a named element that wraps the page (see wrappers).
    """
    stack: list[tuple[str, str, tuple[int, ...], str]] = []  # tag, path, marks above, main element
    blocks: list[tuple[str, tuple[int, ...], str, str]] = []
    tokens: list[str] = []
    text: list[str] = []
    owners: list[list] = []  # of marks: path, tag if it may be a wrapper, holds a headline or main element?

    def here() -> tuple[str, tuple[int, ...], str]:
        return (stack[-1][1], stack[-1][2], stack[-1][3]) if stack else ("", (), "")

    def flush() -> None:
        if text:
            line = " ".join(entities.unescape("".join(text)).split())
            text.clear()
            if line:
                blocks.append((*here(), line))

    def pop(names, scope) -> None:
        for i in range(len(stack) - 1, -1, -1):
            if stack[i][0] in names:
                del stack[i:]
                return
            if stack[i][0] in scope:
                return

    for kind, tag, attributes in events(page):
        if kind == "text":
            text.append(tag)
        elif kind == "raw":
            continue
        elif kind == "open":
            if tag in INLINE:
                if tag in ("br", "wbr", "img"):
                    text.append(" " * (tag == "br"))
                elif attributes:
                    classes, name, hidden = marks(attributes)
                    path, above, main = here()
                    if hidden or marked(classes, bool(main)) or marked(name, bool(main)):
                        flush()
                        owners.append([f"{path}/{tag}", "", False])
                        stack.append((tag, path, (*above, len(owners) - 1), main))
                continue
            flush()
            if tag in ENDS_P:
                pop(("p",), ("table", "button", "td", "th", "article", "section", "div", "body", "main", "li"))
            if tag in SAME:
                pop(SAME[tag], SCOPES[tag])
            classes, name, hidden = marks(attributes)
            path, above, main = here()
            path = f"{path}/{tag}" + (f".{classes.replace(' ', '.')}" if classes else "")
            central = tag == "main" or name == "main"
            if tag in MAIN or central or tag == "h1":
                for k in above:
                    owners[k][2] = True
            if not main and (tag in MAIN or central):
                main = path
            named = not central and (marked(classes, bool(main)) or marked(name, bool(main)))
            outside = tag in OUTSIDE or tag == "header" and not main or hidden
            if (outside or named) and tag not in ("html", "body"):
                owners.append([path, "" if outside and tag != "form" or hidden else tag, False])
                above = (*above, len(owners) - 1)
            tokens.append(path)
            if tag not in VOID:
                stack.append((tag, path, above, main))
        else:
            if tag in INLINE:
                if any(s[0] == tag for s in stack):
                    flush()
                    pop((tag,), ENDS_P)
                continue
            flush()
            if tag == "p" or tag not in SCOPES or any(s[0] == tag for s in stack):
                pop((tag,), ("article", "main", "body", "html") if tag in INLINE else ())
    flush()
    void = wrappers(blocks, owners) if owners else ()
    return [(path, tuple(owners[k][0] for k in above if k not in void), main, line) for path, above, main, line in blocks], tokens


def wrappers(blocks, owners) -> set[int]:
    """Marks of elements that hold the page rather than clutter: forms and named elements with all of its text, and those with
    over half of it that are forms or hold a headline or a main element."""
    held = [0] * len(owners)
    total = 0
    hard = {k for k, o in enumerate(owners) if not o[1]}
    for _, above, _, line in blocks:
        if hard and not hard.isdisjoint(above):
            continue
        total += len(line)
        for k in above:
            held[k] += len(line)
    return {k for k, (_, tag, holds) in enumerate(owners) if tag and total and (held[k] == total or 2 * held[k] > total and (tag == "form" or holds))}


def host_of(url) -> "F.Column":
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]*)", 1)), F.lit(""))


def _tokens(batches):
    for b in batches:
        host, page, token, n, first, chars = [], [], [], [], [], []
        for h, i, text in zip(*(c.to_pylist() for c in b.columns)):
            blocks, tokens = walk(text or "")
            seen: dict[str, list[int]] = {"": [1, 0, 0, 0]}
            for at, t in enumerate(tokens):
                if (s := seen.get(t)) is None:
                    seen[t] = [1, at, 0, 0]
                else:
                    s[0] += 1
            for path, above, _, line in blocks:
                if not above and path in seen:
                    seen[path][2] += len(line)
            for t, s in seen.items():
                host.append(h)
                page.append(i)
                token.append(t)
                n.append(s[0])
                first.append(s[1])
                chars.append(s[2])
        yield pa.record_batch([pa.array(host, pa.string()), pa.array(page, pa.int64()), pa.array(token, pa.string()), pa.array(n, pa.int64()), pa.array(first, pa.int64()), pa.array(chars, pa.int64())], ["host", "page", "token", "n", "first", "chars"])


def templates(pages: DataFrame) -> DataFrame:
    """One row per host of LEAST_PAGES pages or more: (host, n_pages, classes), from pages (host, page, html).

    classes: array of (tokens in template order, pages that hold it, once each?, characters in its slots). Only tokens on
    SUPPORT of the host's pages are listed, so a host has no more of them than 1 / SUPPORT times those of a page.
    """
    met = pages.select("host", "page", "html").mapInArrow(_tokens, "host string, page long, token string, n long, first long, chars long")
    # equal vectors have equal fingerprints: the xor of a hash of (page, occurrences) over the pages that hold the token
    tokens = met.groupBy("host", "token").agg(F.bit_xor(F.xxhash64("page", "n")).alias("vector"), F.count("*").alias("held"), F.max("n").alias("most"), F.avg("first").alias("place"), F.sum("chars").alias("chars"))
    sizes = tokens.where("token = ''").select("host", F.col("held").alias("n_pages")).where(F.col("n_pages") >= LEAST_PAGES)
    tokens = tokens.where("token <> ''").join(sizes, "host").where(F.col("held") >= F.col("n_pages") * SUPPORT)
    classes = tokens.groupBy("host", "n_pages", "vector", "held", "most").agg(F.sort_array(F.collect_list(F.struct("place", "token", "chars"))).alias("members"))
    found = classes.selectExpr("host", "n_pages", "struct(transform(members, x -> x.token) as tokens, held, most = 1 as once, transform(members, x -> x.chars) as chars) as class")
    return found.groupBy("host", "n_pages").agg(F.collect_list("class").alias("classes"))


def slot_of(classes: list[dict], tokens: list[str] | None = None) -> str | None:
    """The template token whose slots hold the host's articles: of tokens that stand once in each page, nested properly
    (a token's parent is a token of the template too), the innermost above more than half of all text, so that of slots that
    tie all are taken. With the tokens of a page only those count, so that each layout of a host has its own slot."""
    here = None if tokens is None else set(tokens)
    once = {t for c in classes if c["once"] for t in c["tokens"] if here is None or t in here}
    nested = {t for t in once if t.rpartition("/")[0] in once or t.count("/") == 1}
    chars = {t: n for c in classes for t, n in zip(c["tokens"], c["chars"]) if here is None or t in here}
    total = sum(chars.values())
    best = None
    holders = [t for t in nested if t.rpartition("/")[2].partition(".")[0] not in LEAVES]
    for t in sorted(holders, key=lambda t: (t.count("/"), t)):
        held = sum(n for p, n in chars.items() if p == t or p.startswith(t + "/"))
        if 2 * held > total and (best is None or t.startswith(best + "/")):
            best = t
    return best


def inside(path: str, of: str) -> bool:
    return path == of or path.startswith(of + "/")


def in_slot(blocks, tokens: list[str], slot: str) -> list:
    """Blocks of the slot without the clutter inside it. The article or main element around the slot, if there is one only,
    adds its headline and other parts, but no other article; in a slot around a single main element with at least half of
    its text that element is taken."""
    steps = slot.split("/")
    around = [p for i in range(2, len(steps) + 1) if steps[i - 1].partition(".")[0] in MAIN and tokens.count(p := "/".join(steps[:i])) == 1]
    region = around[-1] if around else slot
    found = []
    for b in blocks:
        within = slot if inside(b[0], slot) else region
        if not inside(b[0], within) or any(m.startswith(within + "/") for m in b[1]):
            continue
        if within == slot or not any(s.partition(".")[0] == "article" for s in b[0][len(region) :].split("/")):
            found.append(b)
    mains = [b for b in found if b[2] and b[2] != slot and inside(b[2], slot)]
    if len({b[2] for b in mains}) == 1 and tokens.count(mains[0][2]) == 1 and 2 * sum(len(b[3]) for b in mains) >= sum(len(b[3]) for b in found):
        return mains
    return found


def main_text(page: str | None, classes: list[dict] | None = None) -> str:
    """Article of a page: the blocks in its host's slot. Without a template, or text in its slot, of the blocks outside
    clutter those in a main element, else those in an element of a telling name, else all. Blocks are joined by an empty line."""
    blocks, tokens = walk(page or "")
    slot = slot_of(classes, tokens) if classes else None
    chosen = in_slot(blocks, tokens, slot) if slot else []
    if not chosen:
        blocks = [b for b in blocks if not b[1]]
        chosen = [b for b in blocks if b[2]]
    if not chosen:
        hinted = [b for b in blocks if any(HINTS & set(re.split(r"[-_.]", p.partition(".")[2])) for p in b[0].split("/"))]
        # a headline's wrapper may have such a name too
        chosen = hinted if 2 * sum(len(b[3]) for b in hinted) >= sum(len(b[3]) for b in blocks) else blocks
    return "\n\n".join(b[3] for b in chosen)


def _extract(batches):
    for b in batches:
        pages = b.column(2).to_pylist()
        classes = b.column(3).to_pylist()
        text = [main_text(p, c) for p, c in zip(pages, classes)]
        yield pa.record_batch([b.column(0), b.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["id", "url", "text", "n_chars"])


def extract(spark: SparkSession, pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) of every page: its article, empty if there is none.

    Null html is empty; a null or odd URL belongs to the host ''. Repeated rows give repeated rows; extra columns are ignored.
    """
    rows = pages.select(F.col(id_col).cast("long").alias("page"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html")).withColumn("host", host_of(F.col("url")))
    found = durable(spark, templates(rows), "templates")
    if found.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        joined = rows.join(F.broadcast(found), "host", "left")
    else:  # pages of a large host are dealt over copies of its template
        salted = found.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(63))))
        joined = rows.withColumn("salt", F.pmod(F.xxhash64("page", "url"), F.lit(64)).cast("int")).join(salted, ["host", "salt"], "left")
    return joined.select("page", "url", "html", "classes").mapInArrow(_extract, "id long, url string, text string, n_chars long").withColumnRenamed("id", id_col).withColumnRenamed("url", url_col)
