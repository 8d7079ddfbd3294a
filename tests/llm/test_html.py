import random

from propbounds.llm import html_extraction as H

PAGE = (
    "<!DOCTYPE html><html><head><title>{t}</title><style>p{{a:b}}</style><script>var x='</p>';</script></head><body>"
    "<nav><ul><li><a href='/a'>Home</a></li><li><a href='/b'>News</a></li></ul></nav><div class='ad'>Buy this now please</div>"
    "<article><h1>{t}</h1>{body}</article><footer>&copy; Site</footer></body></html>"
)


def pages(n, seed=0):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("etaoinshr") for _ in range(rng.randint(2, 8)))
    out = []
    for _ in range(n):
        paragraphs = [" ".join(word() for _ in range(rng.randint(5, 60))) for _ in range(rng.randint(1, 6))]
        title = word()
        out.append((PAGE.format(t=title, body="".join(f"<p>{p}</p>" for p in paragraphs)), "\n\n".join([title, *paragraphs])))
    return out


def weights(seed=0):
    counts = {}
    for page, _ in pages(40, seed):
        for k, n in H.count_features(page).items():
            counts[k] = counts.get(k, 0) + n
    return H.weights_from(counts)


def test_held_out_pages_are_extracted_exactly():
    w = weights()
    assert all(H.extract(page, w) == text for page, text in pages(60, seed=7))


def test_parts_around_articles_stay_out():
    page = (
        "<html><body><header class='site'><h2>Site name</h2></header><div class='cookie-notice'>We use cookies on this site</div>"
        "<div id='content'><h1>Title here now</h1><p>One two three four five six seven eight.<p>Second &amp; more &#233; here<br>and on.</div>"
        "<div class='sidebar'><ul><li>Related stuff that is quite long, really</ul></div>"
        "<div id='comments'><p>Reader says this is a great article thanks a lot</p></div><form>Your mail <input></form><footer>Words</footer></body></html>"
    )
    assert H.extract(page, weights()) == "Title here now\n\nOne two three four five six seven eight.\n\nSecond & more é here and on."


def test_links_and_lists_inside_stay_in():
    page = (
        "<nav><ul><li><a href=x>Home page</a></ul></nav><article><p>Some words <a href='y'>with a link</a> go on.</p>"
        "<ul><li>first item here</li><li>second <b>item</b></li></ul><!-- no --><p>End.</p></article>"
    )
    assert H.extract(page, weights()) == "Some words with a link go on.\n\nfirst item here\n\nsecond item\n\nEnd."


def test_class_words_inside_an_article_decide_nothing_by_their_parts():
    page = (
        "<article><h1>Title of the page</h1><div class='share-price'><p>The price of a share rose to nine.</p></div>"
        "<section class='side effects'><p>Some people had a headache.</p></section><header class='entry-header'>Who wrote it</header></article>"
    )
    want = "Title of the page\n\nThe price of a share rose to nine.\n\nSome people had a headache.\n\nWho wrote it"
    assert H.extract(page, weights()) == want


def test_elements_around_the_article_are_not_left_out():
    for around in ("<div class='site has-sidebar'>{}</div>", "<form action='x'>{}</form>", "<body class='menu'>{}"):
        for text in ("<article><p>one two three four five six seven</p></article>", "<p>one two three four five six seven</p>"):
            page = around.format(text + "<div class='sidebar'>look here</div>")
            assert H.extract(page, weights()) == "one two three four five six seven"


def test_learned_class_words_override_what_is_customary():
    page = "<article><h1>{}</h1><div class='notice'><p>alpha beta gamma delta epsilon</p></div><p>and more words here</p></article><div class='zzz'>buy this</div>"
    counts = {}
    for k in range(30):
        for f, n in H.count_features(page.format(k)).items():
            counts[f] = counts.get(f, 0) + n
    w = H.weights_from(counts)
    assert w["m@notice"] > H.LEAVE >= w["m@zzz"]
    assert "alpha beta" in H.extract(page.format("t"), w) and "alpha beta" not in H.extract(page.format("t"), weights())
    assert "strange" not in H.extract(page.format("t").replace("and more", "<i class='zzz'>strange</i> and more"), w)


def test_deep_and_broken_pages_take_linear_time():
    import time

    w = weights()
    shapes = ("<i>{}", "<div>{}", "<i>{}</b>", "<span><p>{}", "<svg>{}", "<li><b>{}")
    for shape in shapes:
        seconds = []
        for n in (4_000, 32_000):
            page = "".join(shape.format("w ") for _ in range(n)) + "<h1>x</h1>" * n
            began = time.perf_counter()
            H.extract(page, w)
            seconds.append(time.perf_counter() - began)
        assert seconds[1] < 24 * seconds[0] + 0.5, shape


def reference(page):
    """The article of the template, cut out with regular expressions."""
    import html
    import re

    body = re.search(r"(?s)<article>(.*?)</article>", page)[1]
    blocks = re.split(r"</?(?:h1|p)>", body)
    clean = (re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]*>", "", re.sub(r"<br>", " ", b)))).strip() for b in blocks)
    return "\n\n".join(b for b in clean if b)


def test_query_against_an_independent_reading_of_the_pages(spark):
    sf = "/root/testdata/sf0.01"
    got = {r["page_id"]: (r["text"], r["n_chars"]) for r in H.op8_html_extraction(spark, sf).collect()}
    pages = spark.read.parquet(f"{sf}/pages.parquet").collect()
    assert len(got) == len(pages)
    for r in pages:
        want = reference(r["html"])
        assert got[r["page_id"]] == (want, len(want))


def test_repeated_rows_and_other_columns(spark):
    df = spark.createDataFrame(
        [(1, "u", "<p>a b c", "x", 3)] * 2 + [(None, None, "<p>d e", None, None)],
        "page_id long, url string, html string, text string, n_chars int",
    )
    rows = sorted((r["page_id"] or 0, r["text"], r["n_chars"]) for r in H.extract_pages(df, {}).collect())
    assert rows == [(0, "d e", 3), (1, "a b c", 5), (1, "a b c", 5)]


def test_best_region_is_the_best_of_all_regions():
    rng = random.Random(3)
    for _ in range(200):
        x = [rng.uniform(-3, 3) for _ in range(rng.randint(0, 14))]
        a, b = H.best_region(x)
        every = [sum(x[i:j]) for i in range(len(x)) for j in range(i + 1, len(x) + 1)]
        assert abs(sum(x[a:b]) - max([0.0, *every])) < 1e-9


def test_odd_pages(spark):
    odd = [None, "", "plain text only", "<p>a < b & c &nosuch; d</p>", "<p>" * 3000 + "deep", "<script>never closed", "<div>" + "word " * 50_000]
    df = spark.createDataFrame([(i, None if i % 2 else "u", h) for i, h in enumerate(odd)], "page_id long, url string, html string")
    got = {r["page_id"]: r for r in H.extract_pages(df, {}).collect()}
    assert got[0]["text"] == "" and got[1]["n_chars"] == 0 and got[2]["text"] == "plain text only"
    assert got[3]["text"] == "a < b & c &nosuch; d" and got[4]["text"] == "deep" and got[5]["text"] == ""
    assert got[6]["n_chars"] == 50_000 * 5 - 1
    assert H.extract_pages(df.limit(0), {}).count() == 0


def test_weights_come_from_labelled_pages(spark):
    df = spark.createDataFrame([(i, "u", p) for i, (p, _) in enumerate(pages(30))], "page_id long, url string, html string")
    w = H.weights_from(H.labelled_counts(df))
    assert w["w@p"] > 0 > H.LEAVE > w["m@ad"]
    assert H.labelled_counts(df.limit(0)) == {}
