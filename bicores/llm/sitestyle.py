"""Main text of web pages by a site style tree.

The DOMs of a host's pages are merged by the path of their block elements (tag and class); pages with an article and pages without are two templates of a host. Over the m pages that have an element, the entropy to base m of
its child sequences tells how much its presentation varies, and a block of text that k of them share has content importance 1 - log(k) / log(m), weighted by k in its element's. Presentation and content combine to the
element's measured importance, damped by the number of presentations. What HTML says about an element is its prior, so that the importance of an element is prior * (trust + (1 - trust) * measured): the prior is
FIXED where the tag, a role or a class wholly made of such words names a menu, header, footer, sidebar, advert, notice, form or reader comment, and APART outside the article of a page that has one, which is too low for any
measure to save it; it is HINTED where such a word is only part of a class, and 1 elsewhere. Trust is 1 in the plain flow of an article, so that an article that many pages copy stays, and 0 elsewhere. Branches
and blocks of importance under THRESHOLD go, inside and outside the article alike, and what stays is the text.

Null or empty html gives the empty text; a null or odd url is a host of its own, the empty one; of elements that fewer than three pages have nothing is measured, so that their prior decides. Repeated rows count as
pages of their own and get equal results. Unclosed and misnested tags are closed as browsers would; end tags of head and body may be missing; elements nested deeper than MOST_DEPTH become siblings. Very long pages are parsed in
one pass of linear time. An empty table gives an empty result; a column ``text`` is set anew, other columns aren't read.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter

import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm.store import bounded_batches, persisted

THRESHOLD, DAMPING, LEAST_PAGES, MOST_DEPTH = 0.2, 0.9, 3, 512
FIXED, APART, HINTED = 0.05, 0.1, 0.5
#: Low entries (16 bytes each) up to this number go to every task; beyond it pages meet theirs by a join.
MOST_LOW = 200_000

#: Elements whose content is no text of the page.
RAW = set("script style textarea noscript template iframe svg math object xmp title".split())
BLOCK = set("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup html legend li main menu nav ol option p pre section select summary table tbody td tfoot th thead tr ul".split())
SECTION = set("article aside blockquote body div footer form header html main nav section table ul ol dl fieldset".split())
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"thead", "tbody", "tr", "td", "th"}}
FLOW = set("p h1 h2 h3 h4 h5 h6 blockquote ul ol li dl dt dd pre table thead tbody tfoot tr td th figure figcaption section div hgroup details summary".split())
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6"}
NOISE_TAGS = set("nav footer aside form button select dialog menu input label fieldset header".split())
NOISE_WORDS = set("""nav navbar navigation menu menubar header masthead footer sidebar aside ad ads advert adverts advertisement advertising banner sponsor sponsored promo promotion cookie cookies consent gdpr notice notices
newsletter subscribe subscription signup popup modal overlay share sharing social breadcrumb breadcrumbs comment comments reply replies disqus respond related recommended widget pagination pager login toolbar copyright legal disclaimer skip""".split())
#: Words that name a part of a page's frame without saying what it holds.
FRAME_WORDS = set("area bar bottom box block btn button buttons center col column container content fixed global group holder icons inner item items left link links list main module outer page panel primary region right row secondary section site slot small sticky text thread top unit wrap wrapper".split())
NOISE_ROLES = set("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
#: An article element inside one of these is no main article.
NO_ARTICLE = set("nav footer aside form comment comments reply replies related recommended disqus teaser".split())
TAG = re.compile(r"""(?s)<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:"[^"]*+"|'[^']*+'|[^>"'])*+)>""")
PLAIN_TAG = re.compile(r"(?s)<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>]*)>")
ATTR = re.compile(r"""(?is)([a-z-]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))|\b(hidden)\b""")
RAW_END = {name: re.compile(rf"(?i)</{name}(?=[\s>/])[^>]*>") for name in RAW}
HOST = re.compile(r"(?i)^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]*)")


def words_in(value: str) -> list[str]:
    return [w for w in re.split(r"[^a-z0-9]+", re.sub(r"([a-z])([A-Z])", r"\1-\2", value).lower()) if w]


class Element:
    __slots__ = ("tag", "name", "parent", "prior", "classed", "apart", "article", "flow", "depth", "children", "key", "low")

    def __init__(self, tag: str, attrs: str, parent: Element | None):
        self.tag, self.name, self.parent, self.children, self.depth = tag, tag, parent, [], parent.depth + 1 if parent else 0
        tokens, role, bare = [], "", False
        if attrs and not attrs.isspace():
            for k, a, b, c, hidden in ATTR.findall(attrs):
                value, k = a or b or c, k.lower()
                if k in ("class", "id"):
                    tokens += map(words_in, value.split())
                    self.name += "." + value if k == "class" else ""
                elif k == "role":
                    role = value.lower()
                bare |= bool(hidden) or k == "hidden" or k == "aria-hidden" and value == "true" or k == "style" and bool(re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value.lower()))
        frame = tag in ("html", "body", "main")
        named = [t for t in tokens if NOISE_WORDS.intersection(t)] if not frame else []
        whole = any(all(w in NOISE_WORDS or w in FRAME_WORDS or w.isdigit() for w in t) for t in named)
        self.prior = FIXED if tag in NOISE_TAGS or bare or role in NOISE_ROLES or whole else HINTED if named else 1.0
        self.classed = self.name != tag
        self.apart = bool(parent and parent.apart) or tag in NO_ARTICLE or whole and any(NO_ARTICLE.intersection(t) for t in named)
        #: the innermost article, or else main, that isn't part of something apart
        above = parent.article if parent else None
        self.article = None if self.apart else self if tag == "article" or tag == "main" and above is None else above
        #: plain flow of that article, header elements of it around headings included
        plain = tag in FLOW and (not self.classed or tag in HEADINGS or tag == "p") or tag == "header" and not self.classed
        self.flow = self.article is self or self.article is not None and plain and parent.flow
        self.key, self.low = 0, False


class Page:
    """Blocks of text with their element, and all elements with their child sequences."""

    def __init__(self, html: str | None):
        self.blocks: list[tuple[str, Element]] = []
        self.root = Element("#", "", None)
        self.elements, self.stack, self.open, self.text = [self.root], [self.root], Counter(), []
        self.parse(html or "")
        self.flush()
        #: pages with an article are a template of their own
        self.with_article = any(e.article for _, e in self.blocks)
        for e in self.elements:
            e.key = xxhash.xxh64_intdigest(e.name.encode(), e.parent.key if e.parent else int(self.with_article))

    def parse(self, html: str) -> None:
        at, last, tag_of, gone = 0, html.rfind(">"), TAG, set()
        while (lt := html.find("<", at)) >= 0:
            self.text.append(html[at:lt])
            c = html[lt + 1 : lt + 2]
            if c == "!" or c == "?":
                end, width = (html.find("-->", lt + 4), 3) if html.startswith("<!--", lt) else (html.find(">", lt), 1)
                at = len(html) if end < 0 else end + width
            elif c == "/" or c.isalpha() and c.isascii():
                if lt > last:  # a tag that nothing ends hides the rest
                    return
                found = tag_of.match(html, lt)
                if not found and tag_of is TAG and (c != "/" or html[lt + 2 : lt + 3].isalpha()):
                    tag_of = PLAIN_TAG  # quotes don't pair up from here on
                    found = tag_of.match(html, lt)
                if not found:
                    self.text.append("<")
                    at = lt + 1
                    continue
                at, name = found.end(), found[2].lower()
                if found[1]:
                    self.closed(name)
                elif name in RAW:
                    self.text.append(" ")
                    end = None if name in gone or found[3].endswith("/") else RAW_END[name].search(html, at)
                    if end:
                        at = end.end()
                    elif name in ("script", "style", "textarea", "title") and not found[3].endswith("/"):
                        return
                    else:
                        gone.add(name)
                else:
                    self.opened(name, found[3])
            else:
                self.text.append("<")
                at = lt + 1
        self.text.append(html[at:])

    def flush(self) -> None:
        if self.text:
            words = entities.unescape("".join(self.text)).split()
            self.text = []
            if words:
                self.blocks.append((" ".join(words), self.stack[-1]))

    def pop(self) -> None:
        self.open[self.stack.pop().tag] -= 1

    def opened(self, tag: str, attrs: str) -> None:
        if tag not in BLOCK:
            if tag in ("br", "hr", "wbr", "img"):
                self.text.append("" if tag == "wbr" else " ")
            return
        self.flush()
        over = CLOSES.get(tag, set()) | {"p"}
        if any(self.open[t] for t in over):
            for depth in range(len(self.stack) - 1, 0, -1):
                name = self.stack[depth].tag
                if name in over:
                    while len(self.stack) > depth:
                        self.pop()
                elif name in SECTION:
                    break
        if len(self.stack) > MOST_DEPTH:
            self.pop()
        parent = self.stack[-1]
        parent.children.append(tag)
        self.stack.append(Element(tag, attrs, parent))
        self.elements.append(self.stack[-1])
        self.open[tag] += 1

    def closed(self, tag: str) -> None:
        if tag not in BLOCK:
            return
        self.flush()
        if self.open[tag]:
            while self.stack[-1].tag != tag:
                self.pop()
            self.pop()

    def prior(self, e: Element) -> float:
        """A header element around an article's headings takes their part; what stands beside the page's article is apart from it."""
        own = 1.0 if e.tag == "header" and e.flow else e.prior
        return min(own, APART) if self.with_article and not e.article and e.parent else own

    def features(self) -> set[tuple[int, int, int, float, bool]]:
        """(path, 0, child sequence, prior, trust) and (path, 1, text, prior, trust), paths and variants as hashes."""
        out = set()
        for e in self.elements:
            runs = [c for i, c in enumerate(e.children) if i == 0 or c != e.children[i - 1]]
            out.add((signed(e.key), 0, signed(xxhash.xxh64_intdigest(" ".join(runs))), self.prior(e), e.flow))
        return out | {(signed(e.key), 1, signed(xxhash.xxh64_intdigest(t)), self.prior(e), e.flow) for t, e in self.blocks}

    def main_text(self, low) -> str:
        """Blocks that the tree leaves. low: (path, 0) for branches, (path, text) for blocks. Only branches that hold text below are asked, an article's own place never."""
        for e in self.elements:  # parents come first
            above = e.parent.low if e.parent and e.article is not e else False
            e.low = above or (signed(e.key), 0) in low
        return "\n\n".join(t for t, e in self.blocks if not e.low and (signed(e.key), signed(xxhash.xxh64_intdigest(t))) not in low)


def signed(x: int) -> int:
    return x - 2**64 if x >= 2**63 else x


def host_of(url: str | None) -> str:
    return m[1].lower() if (m := HOST.match(url or "")) else ""


def feature_rows(batches):
    for batch in batches:
        rows = []
        for key, url, html in zip(batch["page_key"], batch["url"], batch["html"], strict=True):
            host = signed(xxhash.xxh64_intdigest(host_of(url)))
            rows += [(key, host, *f) for f in Page(html).features()]
        yield pd.DataFrame(rows, columns=["page_key", "host", "path", "kind", "variant", "prior", "trust"])


def low_of(features: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(host, path, variant) of low importance; variant 0 stands for the whole branch."""
    k, m = F.col("k").cast("double"), F.col("m").cast("double")
    counted = features.groupBy("host", "path", "kind", "variant").agg(F.count("*").alias("k"))
    pages = features.where("kind = 0").groupBy("host", "path").agg(F.count("*").alias("m"), F.min("prior").alias("prior"), F.bool_and("trust").alias("trust"))
    nodes = counted.join(pages, ["host", "path"])
    share, many = F.least(k / m, F.lit(1.0)), F.col("m") >= LEAST_PAGES
    content = F.when(many, 1 - F.log(F.least(k, m)) / F.log(m)).otherwise(1.0)
    branch = nodes.groupBy("host", "path").agg(
        F.sum(F.when((F.col("kind") == 0) & many, -share * F.log(share) / F.log(m)).otherwise(0.0)).alias("presentation"),
        F.sum(F.when(F.col("kind") == 0, 1).otherwise(0)).alias("n"),
        (F.sum(F.when(F.col("kind") == 1, content * k)) / F.sum(F.when(F.col("kind") == 1, k))).alias("content"),
        F.max("m").alias("m"), F.max("prior").alias("prior"), F.max("trust").alias("trust"),
    )
    damp = F.pow(F.lit(DAMPING), F.col("n"))
    # an element without text of its own is measured by its presentation alone only if that says something: one that never varies may hold anything
    measured = F.when((F.col("m") < LEAST_PAGES) | F.col("content").isNull(), 1.0).otherwise((1 - damp) * F.col("presentation") + damp * F.col("content"))
    importance = lambda x: F.col("prior") * F.when(F.col("trust"), 1.0).otherwise(x)
    low = branch.where(importance(measured) < threshold)
    return low.select("host", "path", F.lit(0).cast("long").alias("variant")).unionByName(nodes.where((F.col("kind") == 1) & (importance(content) < threshold)).select("host", "path", "variant"))


def main_texts(pages: DataFrame, url_col="url", html_col="html", most_low: int = MOST_LOW) -> DataFrame:
    """pages with text, the main text of each."""
    bounded_batches(pages.sparkSession)
    keyed = pages.withColumn("_page_key", F.xxhash64(url_col, html_col))
    features = persisted(keyed.select(F.col("_page_key").alias("page_key"), F.col(url_col).alias("url"), F.col(html_col).alias("html")).mapInPandas(feature_rows, "page_key long, host long, path long, kind int, variant long, prior double, trust boolean"))
    low = persisted(low_of(features))
    if low.limit(most_low + 1).count() <= most_low:
        by_host: dict[int, set] = {}
        for host, path, variant in low.toLocalIterator():
            by_host.setdefault(host, set()).add((path, variant))
        sent = pages.sparkSession.sparkContext.broadcast(by_host)

        @F.pandas_udf("string")
        def of(urls: pd.Series, htmls: pd.Series) -> pd.Series:
            hosts = (signed(xxhash.xxh64_intdigest(host_of(u))) for u in urls)
            return pd.Series([Page(h).main_text(sent.value.get(host, ())) for host, h in zip(hosts, htmls, strict=True)], dtype=object)

        return keyed.withColumn("text", of(F.col(url_col), F.col(html_col))).drop("_page_key")

    @F.pandas_udf("string")
    def with_own(htmls: pd.Series, own: pd.Series) -> pd.Series:
        return pd.Series([Page(h).main_text({(x["path"], x["variant"]) for x in n} if n is not None else ()) for h, n in zip(htmls, own, strict=True)], dtype=object)

    hit = features.join(low, (features.host == low.host) & (features.path == low.path) & ((low.variant == 0) | (low.variant == features.variant)), "inner")
    own = hit.groupBy(F.col("page_key").alias("_hit_key")).agg(F.collect_set(F.struct(low.path.alias("path"), low.variant.alias("variant"))).alias("_own"))
    return keyed.join(own, F.col("_page_key") == F.col("_hit_key"), "left").withColumn("text", with_own(F.col(html_col), F.col("_own"))).drop("_page_key", "_hit_key", "_own")


def op1_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    return main_texts(pages).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))
