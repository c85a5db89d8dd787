"""Main text of web pages by two-pass block rules.

The page is cut into blocks at block-level tags. Elements that never hold main text (menus,
footers, scripts and the like) are left out. Pass one decides blocks, inside an article as
anywhere, by link density, length and stop-word density; short blocks outside an article that
speak of cookies, sign-ups or rights are notices. Pass two gives undecided blocks the label
of the nearest decided block, the following one if both are as near (so a heading goes with
its text); where none is decided to be text, the undecided ones stay.

Elements whose class, id or role names furniture (`ad`, `site-footer`, `related-posts`), and
forms, are left out too, unless nothing else on the page is text: then they are wrappers of
it, and only those of reader comments stay out. A name counts as a whole; of compound names
the last part counts, but not behind parts such as `no`, `with` or `post`.

Defined results: null or empty html gives empty text; unclosed and stray tags are taken as
browsers take them (a block start closes a paragraph, an item closes the one before it, ends
of what is not open are passed over); scripts without blanks count two characters as a word;
repeated rows give repeated rows; an empty table gives an empty table; other columns are not
read. Pages are read whole, in time linear in their length.
"""

from __future__ import annotations

import re
from collections import Counter
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.llm.common import table

#: Elements that start a block, those that close an open paragraph, those that never hold main text, and those that have no end.
BLOCKS = set("address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
CLOSE_P = set("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section summary table ul".split())
NEVER = set("aside button canvas dialog fieldset footer head iframe menu nav noscript object script select style svg template textarea title".split())
VOID = set("area base br col embed hr img input link meta source track wbr".split())
#: Elements that an item of the same kind closes, and what the search for it stops at.
ITEMS = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"})}
#: Names of page furniture, those of reader comments, first parts that take a compound name out of the rule, and compound names by their first part.
FURNITURE = set("ad ads advert advertisement banner breadcrumb breadcrumbs consent cookie cookies footer header menu modal nav navbar navigation newsletter notice popup promo related share sharing sidebar social sponsor sponsored subscribe widget".split())
READERS = set("comment comments disqus discussion reactions replies reply response responses".split())
NOT_NAMES = set("article content entry has is main no non not page post show story title with without".split())
FIRST, THEN = set("ad ads breadcrumb comment comments cookie footer nav newsletter promo related share sidebar social sponsored".split()), set("area articles bar banner block box buttons container form icons items links list notice posts section slot stories thread unit widget wrapper".split())
#: Words of notices.
NOTICE = re.compile(r"(?i)\b(cookies?|newsletter|subscribe|sign up|log in|all rights reserved|privacy policy|terms of use|tous droits réservés|connexion|abonnez|alle rechte vorbehalten|datenschutz|anmelden|todos los derechos reservados|suscr[ií]b\w*|iniciar sesión)\b|©")
#: Frequent function words of English, French, German and Spanish.
STOP = set("a an and are as at be by for from has he in is it its of on or that the this to was were will with le la les de des du un une et est en que qui dans pour pas sur au der die das und ist ein eine zu den dem mit von auf für nicht el los las y es que por con para del se una".split())
LONG_WORDS, STOP_SHARE, LINK_SHARE, MOST_LINK, NOTICE_WORDS, WRAPS = 12, 0.12, 0.25, 0.5, 40, 3
_UNSPACED = re.compile("[\u0e00-\u0eff\u1000-\u109f\u1780-\u17ff\u3040-\u30ff\u3400-\u9fff\uf900-\ufaff\U00020000-\U0003ffff]")


def furniture(names: str) -> str:
    """What a class, id or role says of its element: `furniture`, `readers` or nothing."""
    found = ""
    for name in names.lower().split():
        parts = [x for x in re.split(r"[^a-z0-9]+", name) if x]
        if not parts or (len(parts) > 1 and parts[0] in NOT_NAMES):
            continue
        end = parts[-1]
        if end in READERS or (len(parts) > 1 and parts[0] in READERS and end in THEN):
            return "readers"
        if end in FURNITURE or (len(parts) > 1 and parts[0] in FIRST and end in THEN):
            found = "furniture"
    return found


class _Blocks(HTMLParser):
    """blocks: (text, linked characters, inside an article, names of furniture around it)."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.open: list[tuple[str, bool, str]] = []
        self.count: Counter = Counter()  # of open elements by tag
        self.around: Counter = Counter()  # of open elements by what their names say
        self.hidden, self.link = 0, False
        self.text: list[str] = []
        self.linked, self.blocks = 0, []

    def cut(self):
        text = " ".join("".join(self.text).split())
        if text:
            said = "readers" if self.around["readers"] else "furniture" if self.around["furniture"] else ""
            self.blocks.append((text, self.linked, self.count["article"] + self.count["main"] > 0, said))
        self.text, self.linked = [], 0

    def leave(self):
        tag, gone, said = self.open.pop()
        self.count[tag] -= 1
        self.hidden -= gone
        self.around[said] -= 1

    def close_to(self, tags: set[str], stop: set[str] = frozenset()):
        """Closes the innermost open element of these tags unless one of `stop` is inside it."""
        if any(self.count[t] for t in tags):
            for tag, _, _ in reversed(self.open):
                if tag in stop:
                    return
                if tag in tags:
                    break
            while self.open[-1][0] not in tags:
                self.leave()
            self.leave()

    def handle_starttag(self, tag, attrs):
        if tag in BLOCKS:
            self.cut()
        if tag in VOID:
            self.text.append(" ")
            return
        if tag in CLOSE_P:
            self.close_to({"p"})
        if tag in ITEMS:
            self.close_to(*ITEMS[tag])
        self.link |= tag == "a"
        d = dict(attrs)
        article = self.count["article"] + self.count["main"] > 0
        said = "" if tag in ("html", "body", "article", "main") else furniture(f"{d.get('class') or ''} {d.get('id') or ''} {d.get('role') or ''}")
        if tag == "form":
            said = said or "furniture"
        gone = tag in NEVER or (tag == "header" and not article) or "hidden" in d
        if tag in BLOCKS or gone or said:
            self.open.append((tag, gone, said))
            self.count[tag] += 1
            self.hidden += gone
            self.around[said] += 1

    def handle_endtag(self, tag):
        if tag in BLOCKS:
            self.cut()
        if tag == "a":
            self.link = False
        self.close_to({tag})

    def handle_data(self, data):
        if not self.hidden:
            self.text.append(data)
            if self.link:
                self.linked += len("".join(data.split()))


def _decide(text: str, linked: int, article: bool) -> bool | None:
    words = text.split()
    links = linked / max(1, len("".join(words)))
    if links > MOST_LINK or (not article and len(words) <= NOTICE_WORDS and NOTICE.search(text)):
        return False
    if links > LINK_SHARE:
        return None
    unspaced = len(_UNSPACED.findall(text))
    if unspaced > len(text) / 3:
        return True if unspaced >= 2 * LONG_WORDS else None
    stop = sum(w.lower().strip(".,;:!?") in STOP for w in words) / len(words)
    return True if len(words) >= LONG_WORDS and stop >= STOP_SHARE else None


def _labelled(found: list[bool | None]) -> list[bool]:
    """Undecided blocks take the label of the nearest decided one; without any text among those they stay."""
    if True not in found:
        return [x is None for x in found]
    before, last = [], None
    for i, x in enumerate(found):
        last = i if x is not None else last
        before.append(last)
    out, after = [False] * len(found), None
    for i in range(len(found) - 1, -1, -1):
        after = i if found[i] is not None else after
        near = min((abs(j - i), j < i, j) for j in (before[i], after) if j is not None)
        out[i] = bool(found[near[2]])
    return out


def main_blocks(html: str | None) -> list[str]:
    parser = _Blocks()
    parser.feed(html or "")
    parser.close()
    parser.cut()
    blocks = [(text, _decide(text, linked, article), article, said) for text, linked, article, said in parser.blocks]
    out = [b for b in blocks if not b[3]]
    if not any(x or (article and x is None) for _, x, article, _ in out):
        inside = sum(len(t) for t, x, _, said in blocks if x and said == "furniture")
        if inside > WRAPS * sum(len(t) for t, x, _, _ in out if x is None):
            out = [b for b in blocks if b[3] != "readers"]
    return [b[0] for b, x in zip(out, _labelled([b[1] for b in out]), strict=True) if x]


def extract(pages: DataFrame) -> DataFrame:
    """pages(page_id, url, html) -> page_id, url, text, n_chars."""

    def run(batches):
        for b in batches:
            text = ["\n\n".join(main_blocks(h)) for h in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long"), "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op3_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
