"""Pages that no generator of the library has written, and pages meant to take long."""

import time

import pytest

from sparsefront.llm import html_text

S1 = "The harbour was closed for the third day in a row while crews worked to free the grounded vessel, officials said on Tuesday."
S2 = "Engineers expect the tide to help, though nobody would say when traffic might resume or what the delay had cost so far."
S3 = "Residents, meanwhile, watched from the pier and took photographs."
LAYOUTS = [
    # a weblog of the old kind: tables of links, divisions named by id
    (
        f"""<html><head><title>Notes</title><style>p {{color: red}}</style></head><body><div id=topbar><a href=/>Home</a> | <a href=/about>About</a> | <a href=/rss>Feed</a></div>
        <div id="main-content"><div class="post"><h2>Harbour closed</h2><p>{S1}<p>{S2}<ul><li>{S3}<li>Two tugs &amp; a crane were sent.</ul></div></div>
        <div id="sidebar"><h3>Archive</h3><ul><li><a href=/1>March</a><li><a href=/2>April</a></ul></div>
        <div id="footer">Copyright &copy; 2004, all rights reserved</div></body></html>""",
        ["Harbour closed", S1, S2, S3, "Two tugs & a crane were sent."],
    ),
    # a news site: nested sections, figures, consent notice, comments
    (
        f"""<!doctype html><body><div class="consent-popup" role="dialog"><p>We use cookies to improve your visit.</p><button>Accept</button></div>
        <header role=banner><nav><ul><li><a href=a>World</a></li><li><a href=b>Sport</a></li><li><a href=c>Weather</a></li></ul></nav></header>
        <main><article><h1>Ship aground</h1><section><p>{S1}</p><p>{S2} <a href='/more'>Earlier report</a></p></section><section><h2>What comes next</h2><p>{S3}</p></section></article>
        <section class="comments"><h2>Comments</h2><div class="comment"><p>First! I was there and saw the whole thing happen.</p></div></section></main>
        <aside class="related"><a href=x>Ten ships</a><a href=y>Old ports</a></aside><footer><p>Terms of use</p></footer><script>var a = "<p>not text</p>";</script></body>""",
        ["Ship aground", S1, f"{S2} Earlier report", "What comes next", S3],
    ),
    # documentation: a side menu before the text, code, definitions
    (
        f"""<body class="docs"><div class="sidebar-nav"><a href=1>Install</a><a href=2>Use</a><a href=3>Reference</a></div>
        <div role="main" class="document body"><h1>Use</h1><p>{S1}</p><pre>run --now</pre><blockquote>{S2}</blockquote></div>
        <form class="search"><input name=q><button>Search</button></form></body>""",
        ["Use", S1, "run --now", S2],
    ),
]


@pytest.mark.parametrize("page", range(len(LAYOUTS)))
def test_layouts_written_by_hand(page):
    source, want = LAYOUTS[page]
    assert html_text.extract([source], html_text.model())[0] == "\n\n".join(want)


KB = 1 << 18
HARD = ["<div>", "<a '", "<a ='", "<p", "<p ", "<svg>", "<object>x", "<template>", "<template>x</template>", "<!--", "<", "</", "<!", "<a b=", "<head>", "<b>", '<a href="x>text ', "<li><ul>"]


@pytest.mark.parametrize("part", [*HARD, "mixed"])
def test_time_in_proportion(part):
    if part == "mixed":
        source = "<li><ul>" + "<div>" * (KB // 10) + "<li></li></x>" * (KB // 26)
    else:
        source = part * (KB // len(part))
    began = time.process_time()
    html_text.extract([source], html_text.model())
    assert time.process_time() - began < 6  # a quarter of a megabyte; quadratic work would take minutes


def test_nothing_is_swallowed():
    for odd in ("<svg>", "<object>", "<noscript>", "<p class='x", "<a href=\"y", "<template>", "< b", "</ >", "<!doctype>", "a < b > c"):
        source = f"<article><h1>Harbour</h1><p>{S1}</p>{odd} <p>{S2}</p><p>{S3}</p></article>"
        page = html_text.Page(source)  # the reader; an open link is then judged by the model as a link
        assert any(S3 in page.text[i] for i in page.leaf), odd
        assert odd.startswith("<a") or S3 in html_text.extract([source], html_text.model())[0]
