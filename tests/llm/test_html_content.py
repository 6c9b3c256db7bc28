import itertools

from treeseek.llm import html_content as H


def text(page):
    return H.main_text(page, H.builtin_model())


def test_layouts_that_were_not_learned():
    wrong = total = 0
    for page, labels in H.labelled_pages(150, seed=12345):
        found = [p > 0.5 for p in H.builtin_model().marginals(H.parse(page))[1:]]
        wrong += sum(a != bool(b) for a, b in zip(found, labels, strict=True))
        total += len(labels)
    assert wrong / total < 0.01  # mostly wrappers without text of their own


def test_article_without_its_surroundings():
    page = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body>
    <header class="site-header"><h1>Site</h1><a href="/">Home</a></header><nav><ul><li><a href="/a">A</a></li><li><a href="/b">B</a></li></ul></nav>
    <div class="cookie-notice"><p>We use cookies.</p></div><!-- <p>hidden</p> --><div class="ad">Buy now</div>
    <article><h1>Head &amp; more</h1><p><b>First   line &lt;x&gt;.<br><p>Second <i>bold</i>
    line&nbsp;end</p><aside class="related"><ul><li><a href="/x">Other story</a></li></ul></aside><ul><li>One</li><li>Two items of a list that go on</li></ul></article>
    <section class="comments"><h3>Comments</h3><div class="comment"><p>I liked it a lot, thank you for this.</p></div></section>
    <form><label>Mail</label><input type="text"><button>Send</button></form><footer>&copy; site</footer></body></html>"""
    assert text(page) == "Head & more\nFirst line <x>.\nSecond bold line end\nOne\nTwo items of a list that go on"


def test_edge_cases():
    assert text(None) == text("") == text("<html></html>") == text("<nav><a>x</a></nav>") == ""
    assert text("<article><p>cut off in a ta<b") == "cut off in a ta"
    assert text("<article><p>a &am") == "a &am"
    assert text("<article><p>x</i></p>" + "<p>" * 3000 + "long</p></article>").split("\n") == ["x", "long"]
    assert len(text("<article>" + "<p>word word word word</p>" * 20_000 + "</article>")) == 20_000 * 20 - 1
    assert text("<article>" + "<div>" * 4 + "deep text of an article" + "</div>" * 4 + "</article>") == "deep text of an article"
    assert text("<div>" * 5000 + "x" + "</div>" * 5000) in ("", "x")


def test_broken_markup():
    t = H.parse('<p><b>x<br><p>y<li>a<li>b</ul></i><script>"</p>"</script>')
    assert t.tag[1:] == ["p", "b", "br", "p", "li", "li", "script"]
    assert t.parent[1:] == [0, 1, 2, 0, 0, 0, 6]


def test_messages_give_exact_marginals():
    import math

    model = H.builtin_model()
    t = H.parse('<div class="post"><p>some words</p><nav><a href="x">y</a></nav></div>')
    seen, n = H.evidence(t), len(t.tag)
    weight = {}
    for y in itertools.product((0, 1), repeat=n):
        total = sum(model.odds(e) * v for e, v in zip(seen, y, strict=True))
        total += sum(model.edge[1 if t.tag[i] in H.REGION else 0][y[t.parent[i]]][y[i]] for i in range(1, n))
        weight[y] = math.exp(total)
    z = sum(weight.values())
    for i, p in enumerate(model.marginals(t)):
        assert abs(p - sum(w for y, w in weight.items() if y[i]) / z) < 1e-9


def test_frames(spark):
    rows = [(1, "u", "<article><p>Hello there</p></article>", "z"), (None, None, None, "z"), (1, "u", "<article><p>Hello there</p></article>", "z")]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    assert sorted((str(r.page_id), r.text, r.n_chars) for r in H.extract(frame, ["page_id", "url"]).collect()) == [("1", "Hello there", 11)] * 2 + [("None", "", 0)]
    assert H.extract(frame.limit(0), ["page_id", "url"]).count() == 0


def test_embedded_elements_are_judged():
    first, last = "The first sentence of an article goes here.", "The last sentence of the article comes after it."
    for inner in ("<svg class='icon'/>", "<math/>", "<svg viewBox='0 0 1 1'><path d='M0 0'/></svg>", "<object/>", "<script src='a.js'/>", "<iframe src='/v'/>", "<script src=/a/>var t = 1;</script>", "<script src='a'/>var t;</script>", "<textarea>x</textarea>"):
        assert text(f"<article><p>{first} {inner}</p><p>{last}</p></article>") == f"{first}\n{last}"
        assert text(f"<body>{inner}<article><p>{first}</p><p>{last}</p></article></body>") == f"{first}\n{last}"
    assert text(f"<article><p>{first} <svg/></p><p>{last}</p><p>More <svg><path/></svg> of it.</p></article>") == f"{first}\n{last}\nMore of it."
    assert text(f"<article><p>{first} <script src='a'/></p><p>{last}</p><script>var t;</script></article>") == f"{first}\n{last}"
    formula = "<math><mi>x</mi> <mo>=</mo> <mn>2</mn></math>"
    assert text(f"<article><p>{first} Where {formula} holds.</p><p>{last}</p></article>") == f"{first} Where x = 2 holds.\n{last}"
    assert text(f"<article><p>{first} See <svg><title>Fig</title><text>one</text></svg> here.</p><p>{last}</p></article>") == f"{first} See Figone here.\n{last}"
    for name in ("object", "noscript", "template", "svg"):
        assert text(f"<article><p>{first}</p><{name}><p>Words inside of it.</p></{name}><p>{last}</p></article>") == f"{first}\nWords inside of it.\n{last}"
    assert text(f"<body><noscript>Please turn on scripts.</noscript><nav><svg><text>Menu</text></svg></nav><article><p>{first}</p></article></body>") == first
