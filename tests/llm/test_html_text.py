import random

import numpy as np

from chunkgraph.llm import html_text as h

from .helpers import clashing


def test_blocks():
    page = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var a = "</p><p>no";</script></head>
    <body class="with-sidebar"><header>site</header><nav><ul><li>menu</li></ul></nav><!-- <p>no</p> --><div class="ad">buy</div><div id='cookie-notice'>ok?</div>
    <article class="post"><header><h1>A &amp;  B</h1></header><p title="a > b">one<br>two &lt;b&gt; <b>bold</b>
    text<p>next &eacute;&#233;<aside>side</aside><ul><li>x<li>y</ul><form>f</form><div class="comments">c</div><p></p></article>
    <section>outside</section><footer>&copy; foot</footer>"""
    assert h.blocks(page) == ["A & B", "one two <b> bold text", "next éé", "x", "y"]
    assert h.blocks(None) == h.blocks("") == h.blocks("<script>x") == []
    assert h.blocks("plain  text < 5 & more") == ["plain text < 5 & more"]
    assert h.blocks("<div>a</div><div role=navigation>b</div><div>c<div class='addition'>d") == ["a", "c", "d"]
    assert h.blocks("<p>cut <b") == ["cut"]


def test_repeated_runs_against_brute_force():
    rng = np.random.default_rng(2)
    for _ in range(20):
        pages = [rng.integers(0, 4, rng.integers(0, 40)) for _ in range(8)]
        values = np.concatenate([np.append(p, 100 + k) for k, p in enumerate(pages)])
        of = np.repeat(np.arange(8), [len(p) + 1 for p in pages])
        want = np.zeros(len(values), bool)
        grams = {}
        for i in range(len(values) - 4):
            grams.setdefault(tuple(values[i : i + 5]), set()).add(of[i])
        for i in range(len(values) - 4):
            if len(grams[tuple(values[i : i + 5])]) >= max(2, 0.3 * 8):
                want[i : i + 5] = True
        assert (h.repeated_runs(values, of, 5, 2, 0.3) == want).all()


def run(df, **options):
    return sorted(((r.page_id, r.text) for r in h.main_text(df, **options).collect()), key=str)


def test_host_boilerplate(spark):
    rnd = random.Random(3)
    legal = "all rights of this site are with the people who made it"
    rows, want = [], []
    for i in range(60):
        own = " ".join(f"w{rnd.randrange(10**6)}" for _ in range(30))
        shared = "this sentence stands on every third page of it" if i % 3 == 0 else ""
        parts = [own, shared, legal if i % 20 else ""]
        rows.append((i, "https://Host.example:8080/x" if i % 2 else "http://host.example/y?z", "".join(f"<div>{p}</div>" for p in parts)))
        want.append((i, "\n\n".join(p for p in (own, shared) if p)))
    rows += [(100, None, None), (101, "https://other.example", f"<p>{legal}</p>"), (101, "https://other.example", f"<p>{legal}</p>"), (102, "x", "")]
    want += [(100, ""), (101, legal), (101, legal), (102, "")]
    df = clashing(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5))
    assert run(df) == sorted(want, key=str)
    assert run(df, shard_bytes=8000) == sorted(want, key=str)
    assert run(spark.createDataFrame([], "page_id long, url string, html string")) == []


def test_given_pages(spark, small):
    import html
    import re

    df = spark.read.parquet(f"{small}/pages.parquet")
    want = []
    for r in df.collect():
        body = re.search(r"(?s)<article>(.*?)</article>", r.html).group(1)
        parts = (" ".join(html.unescape(re.sub(r"<[^>]*>", "", x)).split()) for x in re.split(r"</?p>|</?h1>", body))
        want.append((r.page_id, "\n\n".join(p for p in parts if p)))
    assert run(df) == sorted(want, key=str)


def test_boilerplate_is_judged_over_all_shards_of_a_host(spark):
    rnd = random.Random(8)
    words = lambda n: " ".join(f"w{rnd.randrange(10**6)}" for _ in range(n))
    notes = [words(12) for _ in range(3)]
    rows, want = [], []
    # large pages, few to a megabyte; copies of a page are no evidence
    for host, pages, size in (("large", 40, 20_000), ("many", 100, 150), ("few", 9, 20_000)):
        least = pages * 4 // 5
        for i in range(pages):
            own = words(size)
            held = [n for n, first in zip(notes, (least - 1, least, pages), strict=True) if i < first]
            kept = held if host == "few" else [n for n in held if n == notes[0]]
            copies = 30 if host == "many" and i == 0 else 1
            rows += [(len(rows) + k, f"http://{host}.example/{i}", "".join(f"<div>{p}</div>" for p in (own, *held))) for k in range(copies)]
            want += ["\n\n".join((own, *kept))] * copies
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(7)
    assert run(df) == run(df, shard_bytes=20_000) == sorted(enumerate(want), key=str)


def test_names_that_also_are_subjects():
    """What the text is about does not make it an advert or a menu; the usual containers still go."""
    assert h.blocks("<article><p class='share price'>shares rose</p><div class='related-work'>others <i class=header>did</i> it</div><section id=notice-of-motion>moved</section></article>") == ["shares rose", "others did it", "moved"]
    for name in ("related-posts", "share-buttons", "social", "comment-list", "reader-comments", "ad", "top-ad", "cookie-bar", "site-footer", "menu", "sidebar left", "newsletter-box", "comments"):
        assert h.blocks(f"<article><p>own</p><div class='x {name} y'>no</div><div id='{name}'>no</div></article>") == ["own"], name


def test_a_teaser_does_not_hide_the_body():
    body = "the body of the page stands in a plain element " * 4
    assert h.blocks(f"<body><article><h2>Another story</h2></article><div>{body}</div></body>") == ["Another story", body.strip()]
    assert h.blocks(f"<body><article>{body}</article><div>Another story</div></body>") == [body.strip()]
    assert h.blocks(f"<body><div><p>{body}</p><p>{body}</p></div></body>") == [body.strip()] * 2
