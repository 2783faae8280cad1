"""Labelled pages: (markup, the words of the article). Some written by hand, others built from a seed; the extractor's
weights are learned from them."""

import random

PAGES = [
    (
        """<!DOCTYPE html><html><head><title>Harbour bridge opens</title><style>p{color:red}</style><script>var a="<p>no</p>";</script></head><body>
<header><div class="logo">Daily Harbour</div><nav><ul><li><a href="/">Home</a></li><li><a href="/n">News</a></li></ul></nav></header>
<div class="cookie-notice">We use cookies to improve this site. Accept</div>
<article><h1>Harbour bridge opens early</h1><p>The new bridge over the harbour was opened on Monday, two weeks ahead of plan.</p>
<div class="ad">Buy cheap tickets today only</div><p>Traffic is expected to move to it within days, the council said in a statement.</p>
<ul><li>Length of four hundred metres</li><li>Two lanes for cycles</li></ul><blockquote>A good day for everyone</blockquote></article>
<aside class="sidebar"><h3>Popular</h3><ul><li><a href="/1">Ten best beaches</a></li></ul></aside>
<section class="comments"><h2>Comments</h2><div class="comment"><p>First! Great to see this at last, well done all.</p></div></section>
<form><label>Your mail</label><input><button>Subscribe</button></form><footer>Copyright Daily Harbour, contact, imprint</footer></body></html>""",
        "Harbour bridge opens early The new bridge over the harbour was opened on Monday, two weeks ahead of plan. Traffic is expected to move to it within days, the council said in a statement. Length of four hundred metres Two lanes for cycles A good day for everyone",
    ),
    (
        """<html><head><title>Soup</title></head><body><div id="nav"><a href="a">Start</a> <a href="b">Recipes</a></div>
<div id="content"><h2>Leek soup</h2><p>Cut three leeks into rings and wash them <b>well</b>.<p>Boil with <a href="stock">stock</a> for twenty minutes and season.</p>
<table><tr><th>Leeks</th><td>three</td></tr></table></div><div class="related-posts"><p>Related: onion tart, potato bake</p></div>
<div id="footer"><p>All recipes tested by hand in our kitchen</p></div></body></html>""",
        "Leek soup Cut three leeks into rings and wash them well . Boil with stock for twenty minutes and season. Leeks three",
    ),
    (
        """<html><body><nav><a href="x">Forum</a></nav><main><h1>On rivers</h1><p>Rivers carry sand to the sea, year after year, and build deltas.</p><p>Some end in deserts.</p>
<div class="share-bar"><span>Share this story</span></div></main><div class="newsletter"><p>Get our letter every week, no spam ever</p></div><footer><p>Imprint and privacy of the river society</p></footer></body></html>""",
        "On rivers Rivers carry sand to the sea, year after year, and build deltas. Some end in deserts.",
    ),
    (
        """<html><body><div class="top-banner"><p>Sale ends soon, everything must go now</p></div><nav><ul><li>One</li><li>Two</li><li>Three</li></ul></nav>
<div class="ad">Win a car this week</div><article><h1>A short note</h1><p>Nothing much happened.</p></article><footer>&copy; note.example &middot; the long footer line with many words of no use to anyone</footer></body></html>""",
        "A short note Nothing much happened.",
    ),
]


def plain_page(seed: int) -> tuple[str, str]:
    """A page whose markup says nothing of what is article: short lines in many elements around long paragraphs."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("bcdfglmnprstv") + r.choice("aeiou") for _ in range(r.randint(1, 4)))
    line = lambda n: " ".join(word() for _ in range(n))
    short = lambda: r.choice(["<div><div>{}</div></div>", "<div><span>{}</span></div>", "<p><b>{}</b></p>", "<ul><li>{}</li></ul>", "<div><em>{}</em><br></div>"]).format(line(r.randint(1, 2)))
    article, markup = [], []
    article.append(line(r.randint(4, 9)))
    markup.append(f"<h2>{article[-1]}</h2>")
    for _ in range(r.randint(2, 6)):
        article.append(line(r.randint(25, 90)))
        markup.append(f"<p>{article[-1]}</p>" if r.random() < 0.7 else f"<div>{article[-1]}</div>")
        if r.random() < 0.3:
            article.append(line(r.randint(2, 5)))
            markup.append(r.choice(["<ul><li>{}</li></ul>", "<table><tr><td>{}</td></tr></table>"]).format(article[-1]))
    last = line(r.randint(25, 60))
    article.append(last)
    markup.append(f"<p>{last}</p>")
    top, bottom = ("".join(short() for _ in range(r.randint(3, 9))) for _ in range(2))
    return f"<html><body>{top}{''.join(markup)}{bottom}</body></html>", " ".join(article)


PAGES += [plain_page(seed) for seed in range(12)]
