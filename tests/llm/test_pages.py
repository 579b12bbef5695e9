import random

from ringscan.llm import pages


def page(own):
    return pages.blocks(f"<p>Our old line</p><p>Outside, {own}</p><article><p>Share this</p><p>{own} has a text of some length</p><p>Call us</p><p>{own} again, and then more of it</p><p>Read on</p></article>")


def test_a_neighbour_decides_outside_an_article_and_both_do_at_its_ends():
    a, b, c = page("the first"), page("number two"), page("a third one")
    inner = "the first has a text of some length Call us the first again, and then more of it"
    assert pages.main_text(a, b, c) == f"Outside, the first {inner}"
    assert pages.main_text(a, b, None) == pages.main_text(a, None, b) == f"Outside, the first Share this {inner} Read on"
    assert pages.main_text(a) == f"Our old line Outside, the first Share this {inner} Read on"


def test_a_long_menu_makes_no_copies_and_copies_tell_nothing():
    menu = "<p>Home and all our many pages</p><p>Imprint, privacy and some other long lines</p>"
    a, b = (pages.blocks(f"{menu}<p>{own}</p>") for own in ("Short body one", "Another text here"))
    assert pages.main_text(a, b, None) == pages.main_text(a, a, b) == "Short body one"
    assert pages.main_text(a, a, a).endswith("Short body one") and pages.main_text(a, a, a).startswith("Home")


def test_words_of_classes_count_less_inside_an_article():
    assert pages.blocks('<div class="legal">x</div><article><div class="legal">y</div><div class="ad">z</div><p class="comment">c</p></article>') == [(True, "y")]


def test_open_paragraphs_close_at_any_depth_but_not_out_of_cells():
    assert pages.blocks("<p class=ad><b><i><u><s><em>x<p>Kept") == [(False, "Kept")]
    assert pages.blocks("<p class=ad><table><td><p>In a cell</table>out") == [(False, "In a cell"), (False, "out")]


def test_alignment_is_longest_however_often_lines_repeat(monkeypatch):
    def longest(a, b):
        row = [0] * (len(b) + 1)
        for x in a:
            row = _next(row, x, b)
        return row[-1]

    def _next(row, x, b):
        out = [0]
        for j, y in enumerate(b):
            out.append(row[j] + 1 if x == y else max(out[-1], row[j + 1]))
        return out

    pick = random.Random(1)
    for listed in (1 << 20, 3):
        monkeypatch.setattr(pages, "LISTED", listed)
        for _ in range(150):
            a, b = ([pick.choice("abcd") for _ in range(pick.randrange(20))] for _ in range(2))
            got = sorted(pages.shared(a, b))
            assert len(got) == longest(a, b)
            at = iter(b)
            assert all(any(a[i] == y for y in at) for i in got)


def test_very_long_pages_of_equal_lines_take_no_quadratic_time():
    import time

    began = time.time()
    a, b = (["same" if i % 2 else f"{k}{i}" for i in range(20_000)] for k in "ab")
    assert len(pages.shared(a, b)) == 10_000
    assert pages.blocks("<div><span>" * 20_000 + "x") == [(False, "x")]
    assert time.time() - began < 20
