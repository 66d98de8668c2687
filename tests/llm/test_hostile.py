"""Short texts that are built to be slow, large or misread."""

import random
import re
import time

import pytest

from scc_engine.llm import html_extract, secrets

VALUE = "S3cretValue9x"


@pytest.mark.parametrize(
    "text",
    [
        'cfg["password"] = "{}"',
        'os.environ["DB_PASSWORD"]="{}"',
        "<password>{}</password>",
        '<db-password kind="x"> {} </db-password>',
        '<property name="db.password" value="{}"/>',
        'password:\n  "{}"',
        "password: |\n  {}\n",
        'const password: string = "{}"',
        'password = """{}"""',
        "password = b'{}'",
        'a = "{}"\npassword = a + a',
    ],
)
def test_lexer_finds_the_literal(text):
    text = text.format(VALUE)
    assert (text.index(VALUE), 3, text.index(VALUE) + len(VALUE)) in secrets.lexed_spans(text)


@pytest.mark.parametrize("text", ["secret:\n  username: " + VALUE, 'password: str = "abcd"', "Note:\n  " + VALUE, f"<user>{VALUE}</user>"])
def test_lexer_leaves_others_alone(text):
    assert secrets.lexed_spans(text) == []


def test_lexer_follows_a_constant_to_all_its_literals():
    text = 'x = "aB3$"\n' + "".join(f'y{i} = "k9Z{i}!"\nx = x + y{i}\n' for i in range(300)) + "password = x"
    found = [text[a:b] for a, _, b in secrets.lexed_spans(text)]
    assert found == ["aB3$", *(f"k9Z{i}!" for i in range(300))]


def test_lexer_scores_all_literals_of_one_value():
    literals = " + ".join(f'"k9Z{i}!"' for i in range(100))
    assert len(secrets.lexed_spans(f"password = {literals}")) == 100
    assert secrets.lexed_spans(f'password = {literals} + "{{" + "a" + "}}"') == []  # a template, which the first pieces don't show


def test_base_spans_against_a_scan_from_every_place():
    rng = random.Random(4)
    bits = ["password", "API_KEY", "apikey", "token", '"', "'", " ", "=", ":", "AKIA", "ABCDEF0123456789", "deadbeef", "0123456789abcdef", "x", "é", "\n", "Secret", "+/_.-"]
    kinds = [r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", "AKIA[A-Z0-9]+", "[0-9a-f]+"]
    for _ in range(400):
        text = "".join(rng.choice(bits) for _ in range(rng.randrange(40)))
        want = []
        for kind, pattern in enumerate(kinds):
            at, found = 0, re.compile(pattern, re.I | re.A if kind == 0 else 0)
            while at < len(text):
                m = found.match(text, at)
                if m is None:
                    at += 1
                    continue
                if (len(m[2]) >= 6) if kind == 0 else m.end() - m.start() >= (20, 24)[kind - 1]:
                    want.append((m.start(), kind, m.end()))
                at = m.end()
        assert secrets.base_spans(text) == sorted(want)


@pytest.mark.parametrize(
    "text",
    [
        f"x = '{VALUE}'\n" + "x = x + x\n" * 90_000 + "password = x",
        "".join(f"x{i} = x{i - 1} + '{VALUE}{i}'\n" for i in range(25_000)),
        "a=" * 500_000,
        'a="' * 200_000,
        "a: b[" * 200_000,
        "<a " * 300_000,
        "password" * 130_000,
        "".join(f"password = password + 'S3cret{i}'\n" for i in range(25_000)),
        "x='aB3$'\ny='k9Z!'\n" + "x = x + y\ny = y + x\n" * 20_000 + "password=x",
    ],
)
def test_lexer_is_quick_on_hostile_text(text):
    start = time.process_time()
    spans = secrets.lexed_spans(text)
    assert len(spans) < 30_000 and time.process_time() - start < 5


@pytest.mark.parametrize(
    "page",
    [
        "<div>a, b " * 40_000,
        "<a " * 100_000,
        "<p x='" * 60_000,
        "<p x='<b y=\"" * 40_000 + ">",
        "<b>" * 40_000 + "<p>x, y</p>" * 40_000,
        "<div>" * 40_000 + "</section>" * 40_000,
        "<table><tr><td>" * 20_000 + "x, y",
        "<!--" * 200_000,
    ],
)
def test_extraction_is_quick_on_broken_markup(page):
    start = time.process_time()
    html_extract.main_text(page)
    assert time.process_time() - start < 5


LONG = "A sentence of the article, with commas, that says what there is to say of it, at some length. " * 3


@pytest.mark.parametrize(
    "page",
    [
        '<div class="layout with-sidebar"><article><p>{}</p></article></div><p>Small, foot, text.</p>',
        '<div id="page" class="has-header"><div><p>{}</p></div></div><div><p>Other, text, on the page.</p></div>',
        '<div class="content responsive"><article><p>{}</p></article></div>',
        '<div class="legal-news"><article><p>{}</p></article></div>',
        '<div class="wrap"><article><p>{}</p></article><div class="comments"><article><p>Reader, says, this.</p></article></div></div>',
        '<article><p>{}</p><div class="sidebar"><p>Side, bar.</p></div></article>',
    ],
)
def test_a_layouts_name_does_not_hide_the_article(page):
    assert html_extract.main_text(page.format(LONG)) == LONG.strip()


def test_formulas_and_labels_are_text():
    assert html_extract.main_text(f"<article><p>{LONG}<math><mi>x</mi></math> <label>is</label> it</p></article>") == LONG + "x is it"
