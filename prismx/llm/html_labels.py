"""A small labelled table for the block classifier: pages whose blocks start with + (article) or - (not).

The first pages are hand-made. The others are put together from the sentences and the boxes below,
so that each kind of box holds short and long text, inside and outside of a marked article, and
pages without any marks tell the article by links and neighbours alone.
"""

LABELLED_PAGES = [
    """<html><body><header><a href=/>-Daily Harbour</a></header><nav><ul><li><a href=/a>-World</a></li><li><a href=/b>-Sport</a></li>
<li><a href=/c>-Weather today</a></li></ul></nav><article><h1>+Ferry returns after repairs</h1><p>+The old ferry crossed the bay again on Monday
after eleven weeks in the yard, and some two hundred people stood at the pier to see it leave.</p><p>+It was late.</p>
<p>+Its captain said the new engine needs a third less fuel and hardly shakes the cups in the galley any more.</p></article>
<aside><h3>-Most read</h3><p>-Ten walks along the coast for a long weekend with children and dogs</p></aside>
<footer>-Copyright Daily Harbour. <a href=/t>Terms</a> <a href=/p>Privacy</a></footer></body></html>""",
    """<body><div class="cookie-notice">-We use cookies to keep this site running and to learn how it is read. <a href=#>Accept</a></div>
<div id=content><h2>+How to prune a pear tree</h2><p>+Wait for a dry day in late winter, when the buds are still closed, and take out dead wood first.</p>
<ul><li>+Cut above an outer bud.</li><li>+Keep the middle open.</li></ul><p>+Never take more than a quarter in one year.</p></div>
<div class="comments"><h4>-Comments</h4><p>-I tried this last spring and my tree has never carried so much fruit, thank you for writing it down!</p></div>
<div class=sidebar><p>-Newsletter: a letter each Friday with what to do in the garden this week.</p></div></body>""",
    """<body><div><a href=/1>-Home</a> <a href=/2>-Archive</a> <a href=/3>-About us</a></div><div>+The committee met for three hours and agreed on little, but its minutes,
which run to forty pages, are a fine account of how the harbour was planned, paid for and nearly lost in the spring storm.</div>
<div>+A second meeting is planned for May, when the engineers will bring their drawings and the council its figures for the years to come.</div>
<div><a href=/x>-Next story</a></div><div><a href=/c>-Contact</a></div></body>""",
    """<body><main><h1>+Notes on sourdough</h1><div class="ad">-Try our flour, milled on stone since 1902, now at half the price in all shops.</div><p>+Flour, water, salt.</p>
<p>+Feed the starter twice a day, keep it warm, and use it when it has doubled, which takes from four to eight hours.</p>
<form>-Your e-mail <button>-Subscribe now</button></form><p>+Bake hot.</p></main><footer><p>-Made by a small bakery at the river, which has nothing to sell on Sundays.</p></footer></body>""",
    """<body><div role=banner>-The Evening Post</div><div role=navigation><a href=/u>-Up</a></div><section class="post"><h3>+Lost dog found</h3><p>+He had slept in the boat house.</p>
<blockquote>+We had given up hope, said the owner, and then he simply walked in and asked for his dinner.</blockquote><div class="share-buttons"><a href=/s>-Share</a> <a href=/m>-Mail</a></div></section>
<div class="related"><h4>-Read also</h4><ul><li><a href=/r1>-A cat that takes the bus to school every morning</a></li><li><a href=/r2>-Geese on the runway again</a></li></ul></div></body>""",
    """<body><table><tr><td><a href=/1>-News</a><br><a href=/2>-Jobs</a></td><td>+In the first week after the thaw the river rose by two metres and took the footbridge with it, as it
had done forty years before, so that the children walked to school by the mill.</td></tr></table><div class="popup">-Sign in to read on, it costs nothing and takes a minute of your time.</div>
<article><p>+Short.</p><p>+One more line.</p><div class=comment-list><p>-First!</p><p>-This is the best text on bridges that I have read in a very long time.</p></div></article></body>""",
    """<body><article><header><h1>+A quiet year</h1></header><p>+Nothing burned, nobody left, and the harvest was as good as any.</p><aside>-From the archive: the year of the great fire and those after it</aside>
<p>+The bells were cast anew.</p><footer>-Filed under: <a href=/v>village</a>, <a href=/y>year</a></footer></article><div class="widget">-Weather: rain until the evening, then clear.</div></body>""",
    """<body><div class=menu>-Menu</div><div>+Old records show that the well was dug in a single summer by nine men and a boy, and that it has never run dry since then.</div><div><a href=/l>-Login</a></div>
<div>+The boy's name is not given, but his wages are: a loaf a day, a pair of shoes, and leave to draw water for his mother as long as she lived.</div><div><a href=/i>-Imprint</a></div></body>""",
]

_SHORT = ["It rained.", "Nobody came back that night.", "Three days passed.", "Then the door opened.", "So it went on."]
_LONG = [
    "The old mill at the end of the valley had stood empty for thirty years before a young couple from the coast bought it and began to clear the channel.",
    "When the water reached the wheel again in the spring, the whole village came to see it turn, and somebody had brought a table, bread and a barrel of cider.",
    "They grind rye and spelt on two days of the week, and on the others they repair what broke on those two, which is the greater part of their work.",
    "A mill, they say, is a clock that one has to feed, and whoever owns one no longer owns his time, but knows at any hour how high the river stands.",
]
_CHROME_SHORT = ["All about us", "Follow our letters", "Read by many", "More of this"]
_CHROME_LONG = [
    "This site is made by a small team that is paid by its readers alone, holds no shares in any of the firms it writes about, and answers every letter that reaches it within a week or two.",
    "We and our partners store small files on your device to remember your choices, to count visits and to show offers that fit you, and you may change your mind about each of them at any time below.",
    "Thank you for this text, which I read twice and sent to my sister, since our grandfather worked in that very place and used to tell us much the same story when we were children at his table.",
    "Leave your name and where you live, choose how often you would like to hear from us, and tell us in a few words what you would rather read about in the coming weeks and months of this year.",
]
_BOXES = [
    "<footer>{}</footer>", "<aside>{}</aside>", "<form>{}</form>", "<nav>{}</nav>", "<div class=comments><div>{}</div></div>", '<section id="comment-list"><p>{}</p></section>',
    '<div class="cookie-consent"><p>{}</p></div>', "<div class=sidebar><p>{}</p></div>", '<div class="ad">{}</div>', "<div role=contentinfo>{}</div>", '<div id=notice>{}</div>', "<div class='newsletter signup'>{}</div>",
]
_HOMES = ["<article>{}</article>", "<main>{}</main>", '<div id="content">{}</div>', "<div>{}</div>", "{}"]


def _paragraphs(texts: list[str], tag: str = "p") -> str:
    return "".join(f"<{tag}>+{t}</{tag}>" for t in texts)


def _links(count: int, words: str) -> str:
    return "<div>" + " ".join(f"<a href=/{k}>-{words}</a>" for k in range(count)) + "</div>"


def _built() -> list[str]:
    out = []
    for k, box in enumerate(_BOXES):
        home = _HOMES[k % len(_HOMES)]
        short, long = _CHROME_SHORT[k % 4], _CHROME_LONG[k % 4]
        story = _paragraphs([_LONG[k % 4], _SHORT[k % 5], _LONG[(k + 1) % 4]])
        out.append(f"<body>{box.format('-' + long)}{home.format(story)}{box.format('-' + short)}</body>")
        out.append(f"<body>{home.format(_paragraphs([_SHORT[k % 5], _LONG[k % 4]]) + box.format('-' + long) + _paragraphs([_LONG[(k + 2) % 4]]))}{box.format('-' + long)}</body>")
    for k, tag in enumerate(["p", "div", "td", "p"]):
        lines = [_SHORT[k], _LONG[k], _SHORT[k + 1], _LONG[(k + 1) % 4], _SHORT[(k + 2) % 5]]
        body = _paragraphs(lines, tag)
        out.append(f"<body>{_links(6, 'Home of ' + _CHROME_SHORT[k])}{body}{_links(5, _CHROME_LONG[k][:40].rstrip())}</body>")
        out.append(f"<body><div><a href=/s>-{_CHROME_SHORT[k]}</a></div><h2>+{_SHORT[k]}</h2>{body}<div>-{_CHROME_SHORT[k]} <a href=/1>here</a> <a href=/2>there and more</a></div></body>")
        out += [f"<body>{body}</body>", f"<body>{_links(4 + k, 'Home and more')}{body}</body>", f"<body>{body}{_links(3, 'Away and on')}</body>"]
        out += [f"<article>{_paragraphs([t])}</article>" for t in (_SHORT[k], _LONG[k])] + [f"<body>{_paragraphs([_LONG[k], _SHORT[k]], tag)}</body>"]
        for home in ("<article>{}</article>", "<main>{}</main>"):
            told = f"<p>+{_SHORT[k]}</p><p><a href=/s>+{_LONG[k][:45].rstrip()}</a></p><p>+{_LONG[k]}</p><p>+{_SHORT[k + 1]}</p><ul><li><a href=/t>+{_CHROME_SHORT[k]}</a></li><li><a href=/u>+{_SHORT[k]}</a></li></ul>"
            out.append(f"<body>{_links(5, 'Home')}{home.format(told)}{_links(5, 'Away')}</body>")
        out.append(f"<body><div>-{_CHROME_SHORT[k]}</div>{_links(4, 'Off to ' + _CHROME_SHORT[k])}{body}<div>-{_CHROME_SHORT[(k + 1) % 4]}</div>{_links(4, 'Away')}<div>-Made by {k} friends of the house</div></body>")
        out.append(f"<body>{_links(4, 'Up')}<h3>-{_CHROME_SHORT[k]}</h3>{_links(2, 'One that is read now')}<h2>+{_SHORT[k]}</h2>{body}<h3>-{_CHROME_SHORT[(k + 2) % 4]}</h3>{_links(5, _LONG[k][:50].rstrip())}</body>")
        out.append(f"<body>{_links(3, _LONG[k][:60].rstrip())}<div>+{_LONG[k]} <a href=/v>as told before</a></div>{_links(9, 'One more')}</body>")
    return out


LABELLED_PAGES += _built()
