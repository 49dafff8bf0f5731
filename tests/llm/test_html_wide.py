import random

from derivex.llm import html


def _tree(state, n):
    """A page whose body has ``n`` children of few kinds."""
    parts = []
    for _ in range(n):
        tag = state.choice(("p", "div", "ul", "h2"))
        parts.append(f"<{tag}>" + "".join(state.choice(("<b>x</b>", "<i>y</i>", "<a>z</a>")) for _ in range(state.randrange(4))) + f"</{tag}>")
    return html.fold(html.parse("<body>" + "".join(parts) + "</body>"))[0]


def test_long_sibling_lists_are_matched_as_short_ones_are(monkeypatch):
    state = random.Random(3)
    for n, m in ((1, 9), (9, 1), (40, 33), (57, 90), (90, 57)):
        a, b = _tree(state, n), _tree(state, m)
        found = []
        for cells in (10**9, 0):
            monkeypatch.setattr(html, "DP_CELLS", cells)
            pairs = []
            found.append((html.simple_tree_matching(a, b, pairs), html.simple_tree_matching(a, b), pairs))
        assert found[0] == found[1]
        assert found[0][0] == found[0][1] == len(found[0][2])


def test_long_sibling_lists_are_matched_optimally():
    """First fit would give away all that stands before the one late match."""
    a = html.fold(html.parse("<body><h2>x</h2>" + "<p>a</p><ul>b</ul>" * 300 + "</body>"))[0]
    b = html.fold(html.parse("<body>" + "<p>a</p><ul>b</ul>" * 300 + "<h2>x</h2></body>"))[0]
    assert html.simple_tree_matching(a, b) >= 602
