import re
import time
from html.parser import HTMLParser

import pytest

from ivskyline.llm import html
from ivskyline.llm.html import BAD, GOOD, blocks_of, classify, extracted, first_pass, main_text

PROSE = "The cat of the house was in the garden and it is that we all have to be with the man on the hill for a long time, and the dog was there too with all of the friends from the town that were by the river."


@pytest.mark.parametrize(
    "page, text",
    [
        (f"<html><head><title>T</title></head><body><nav><a href=/>Home</a></nav><article><h1>Title</h1><p>{PROSE}<br>x<p>Two &amp; <b>three</b>&nbsp;four</article><footer>foot</footer></body></html>", f"Title\n\n{PROSE} x\n\nTwo & three four"),
        ("<main><p>a</p><div class='ad'>buy</div><aside>no</aside><form>no</form><script>var x='<p>no</p>'</script><style>p{}</style><!-- no --><p>b</p><section id=comments><p>nice</p></section></main>", "a\n\nb"),
        ("<article><ul><li>one<li>two</ul><table><tr><td>x<td>y</table></article>", "one\n\ntwo\n\nx\n\ny"),
        (f"<div class=menu><a href=1>a</a></div><div><p>{PROSE}</p><p>It is so.</p><p>{PROSE}</p></div><div>&copy; 2020</div>", f"{PROSE}\n\nIt is so.\n\n{PROSE}"),
        ("<article><p>a  \n\t b</p></article>", "a b"),
        ("<article><p>1 < 2 and 3 > 2</p></article>", "1 < 2 and 3 > 2"),
        ("<article><header><h1>In</h1></header><p>x</article><header>Out</header>", "In\n\nx"),
        ("<article><p hidden>no</p><div role=navigation>no</div><div style='display: none'>no</div><p>yes</p></article>", "yes"),
        (f"<div class=siteHeader><p>{PROSE}</p></div><article><div class=entry-header><h1>Head</h1></div><p>{PROSE}</p><div class=commentList><p>{PROSE}</p></div></article>", f"Head\n\n{PROSE}"),
        ("<div class=content><h2>Head</h2><p>It is the first of the lines that we have, and it is not a long one at all.</p><p>So.</p><p>It is the last of the lines that we have, and it is not a long one at all.</p></div>", "Head\n\nIt is the first of the lines that we have, and it is not a long one at all.\n\nSo.\n\nIt is the last of the lines that we have, and it is not a long one at all."),
        ("<ARTICLE><P>UP</P><NAV>no</NAV><P CLASS=AD>no</P></ARTICLE>", "UP"),
        ("<article><p>open", "open"),
        ("", ""),
        (None, ""),
        ("<p>", ""),
        ("<", "<"),
        ("plain", "plain"),
        ("<article></article><p>alone</p>", "alone"),
        ('<article><p>More <span class="ad">x</span> end of the sentence.</p></article>', "More end of the sentence."),
        ('<article><p>A <i aria-hidden="true">*</i>b <a class="share" href=x>S <span>t</span>u</a> c.</p></article>', "A b c."),
        ("<article><p>a<script>var x='</p>'</script> b <svg><path/></svg>c <b class=ad><i>x</b> d</p><p>e</p></article>", "a b c d\n\ne"),
        ("<article><span class=ad><p>x</span></p><p>kept</p></article>", "kept"),
        ("<head><title>T</title><body><p>alone", "alone"),
        (f"<article><p>{PROSE}</p><ul><li><a href=1>one</a><li>and<li><a href=2>two</a></ul><p>a | b | c</p></article>", f"{PROSE}\n\na | b | c"),
    ],
)
def test_pages(page, text):
    assert main_text(page) == text


def test_links_make_a_block_a_menu():
    links = "".join(f"<a href=/{k}>The link of the page and more {k}</a> " for k in range(20))
    assert main_text(f"<div>{links}</div><div>{PROSE}</div>") == PROSE


def test_long_pages_and_odd_rows(spark):
    page = "<article>" + "".join(f"<p>word {k} of the text</p>" for k in range(20_000)) + "</article>"
    rows = [(1, "u", page), (None, None, None), (2, "u", ""), (2, "u", "")]
    got = extracted(spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, text int")).collect()
    assert len(got) == 4 and got[0].text.count("\n\n") == 19_999
    assert [r.text for r in got[1:]] == ["", "", ""]
    assert extracted(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


@pytest.mark.parametrize("page", ["<div>" * 60_000 + "</p></br>" * 60_000 + "x", "<b><p>" * 40_000 + "x</b></i>" * 40_000, "<li><span>" * 60_000 + "x", "<table><tr><td>" * 20_000 + "x"])
def test_deep_unclosed_markup_takes_linear_time(page):
    start = time.perf_counter()
    main_text(page)
    assert time.perf_counter() - start < 10


class PlainPage(HTMLParser):
    """The blocks of well-nested pages: (text, link characters, excluded, in an article, in a heading)."""

    def __init__(self, page):
        super().__init__(convert_charrefs=False)
        self.open, self.blocks, self.now = [], [], None
        self.feed(page)
        self.close()

    def handle_starttag(self, tag, attrs):
        if tag in html.BLOCK_TAGS:
            self.now = None
            for k in range(len(self.open) - 1, -1, -1):
                if self.open[k][0] == "p" or self.open[k][0] == tag and tag in ("li", "td", "th", "tr", "dt", "dd"):
                    del self.open[k:]
                    break
                if self.open[k][0] in ("ul", "ol", "table", "td", "dl"):
                    break
        if tag == "br":
            return self.handle_data(" ")
        if tag not in html.VOID_TAGS:
            inside = any(t[2] for t in self.open)
            raw = " ".join(f'{k}="{v}"' if v is not None else k for k, v in attrs)
            self.open.append((tag, html._marked(tag, raw, inside), tag in ("article", "main")))

    def handle_endtag(self, tag):
        if tag in html.BLOCK_TAGS:
            self.now = None
        if any(t[0] == tag for t in self.open):
            while self.open.pop()[0] != tag:
                pass

    def handle_data(self, data):
        if any(t[0] in html.RAW_TAGS for t in self.open):
            return
        out, inside = any(t[1] for t in self.open), any(t[2] for t in self.open)
        if self.now is None or self.now[2] and not out:
            if not data.strip():
                return
            self.now = [[], [], out, inside, any(t[0] in html.HEADINGS for t in self.open)]
            self.blocks.append(self.now)
        elif out and not self.now[2]:
            return
        self.now[0].append(data)
        if any(t[0] == "a" for t in self.open):
            self.now[1].append(data.strip())

    def handle_entityref(self, name):
        self.handle_data(f"&{name};")

    def handle_charref(self, name):
        self.handle_data(f"&#{name};")


def plain_text(page):
    """Both passes, each block by itself."""
    import html as entities

    blocks = [(re.sub(r"[\s\x00-\x1f\x7f\u200b\ufeff]+", " ", entities.unescape("".join(b[0]))).strip(), b) for b in PlainPage(page).blocks]
    blocks = [b for b in blocks if b[0]]
    article = any(b[3] and not b[2] for _, b in blocks)
    blocks = [b for b in blocks if not article or b[1][3] and not b[1][2]]

    def decided(text, b):
        links = sum(map(len, b[1])) / max(1, len("".join(x.strip() for x in b[0])))
        if b[2] or links > (0.9 if article else 0.4) or len(text) < 70 and links and not article:
            return "bad"
        words = text.lower().split()
        density = sum(w.strip(".,;:!?") in html.STOP_WORDS for w in words) / len(words)
        if len(text) >= 200 and density >= 0.16 and links <= 0.4:
            return "good"
        return "bad" if not article and len(text) >= 70 and density < 0.08 else None if len(text) < 70 else "near"

    first = [decided(*b) for b in blocks]
    if "good" not in first:
        first = ["good" if x == "near" else x for x in first]
    edge = "good" if article else "bad"
    kept = []
    for k, x in enumerate(first):
        before = next((y for y in first[:k][::-1] if y in ("good", "bad")), edge)
        after = next((y for y in first[k + 1 :] if y in ("good", "bad")), edge)
        several = (before == "good") + (after == "good")
        kept.append(x == "good" or x != "bad" and (several == 2 or several == 1 and (article or x == "near" or blocks[k][1][4] and after == "good")))
    if not any(kept):
        kept = [x is None for x in first]
    return "\n\n".join(t for (t, _), keep in zip(blocks, kept, strict=True) if keep)


def test_whole_table_against_a_plain_version(spark, sf):
    from ivskyline.llm.html import op8_main_text

    pages = spark.read.parquet(f"{sf}/pages.parquet").collect()
    got = {r.page_id: r for r in op8_main_text(spark, sf).collect()}
    assert len(got) == len(pages)
    for p in pages:
        want = plain_text(p.html or "")
        assert (got[p.page_id].text, got[p.page_id].n_chars, got[p.page_id].url) == (want, len(want), p.url)


def test_without_its_marks_the_word_rules_decide_a_page(spark, sf):
    """The same pages with the article mark taken away: the rules alone find most of the text, and nothing that is marked out."""
    kept = total = 0
    for p in spark.read.parquet(f"{sf}/pages.parquet").collect():
        whole = main_text(p.html).split("\n\n")
        bare = main_text(re.sub(r"</?(?:article|main)\b[^>]*>", "<div>", p.html or "")).split("\n\n")
        assert set(bare) <= set(whole)
        kept, total = kept + sum(map(len, bare)), total + sum(map(len, whole))
    assert kept > 0.85 * total  # 0.88 here: what goes are sparse blocks, which no mark vouches for


def test_both_passes_decide_blocks(spark, sf):
    """In articles the first pass decides the dense blocks and neighbours the rest."""
    first = rest = 0
    for p in spark.read.parquet(f"{sf}/pages.parquet").collect():
        cut = [(t, b) for b in blocks_of(p.html or "") if (t := b.text())]
        own = [first_pass(t, b, True) for t, b in cut if b.inside and not b.out]
        decided = sum(x in (GOOD, BAD) for x in own)
        first, rest = first + decided, rest + len(own) - decided
        assert sum(x == GOOD for x in classify(cut)) <= len(own)
    assert first > 100 and rest > 100
