import hashlib
import random
import re
from html import unescape

import numpy as np
import pytest

from spacejoin.llm import chat
from spacejoin.llm.html_text import LineBlockSpec, dense, extract, main_text
from spacejoin.llm.queries import op9_chat_format
from spacejoin.llm.scratch import Scratch

LONG = "A sentence of the article that is long enough to be dense. "


def page(body):
    return f"<html><head><title>t</title><script>var a='</p>'</script><style>p{{}}</style></head><body>{body}</body></html>"


def test_article_is_kept_and_boilerplate_goes():
    html = page(
        '<nav><ul><li><a href="/">Home</a></li></ul></nav><div class="ad">Buy</div>'
        f"<article><h1>Head &amp; more</h1><p>{LONG}<br>next\n  line</p><p>Be.</p>"
        f'<aside>{LONG}</aside><div class="comments"><p>{LONG}</p></div><form><p>{LONG}</p></form></article>'
        f"<footer><p>{LONG}</p></footer>"
    )
    assert main_text(html) == f"Head & more\n\n{LONG}next line\n\nBe."


def test_without_article_the_dense_block_wins():
    html = page(f'<div class="menu">a | b</div><div><p>{LONG * 3}</p><p>x &lt; y &#233;</p></div><div id="footer">{LONG}</div>')
    assert main_text(html) == f"{(LONG * 3).strip()}\n\nx < y é"


def test_dense_text_outside_the_article_stays():
    card = "<article><h2>Other story</h2><p>Read on.</p></article>"
    body = f"<div><p>{LONG}</p><p>Short one.</p><p>{LONG * 2}</p></div>"
    want = [LONG.strip(), "Short one.", (LONG * 2).strip()]
    # a teaser is an article by its tag, but its text never becomes dense
    assert main_text(page(f"{body}{card}")).split("\n\n") == want
    assert main_text(page(f"{card}{body}")).split("\n\n") == want
    assert main_text(page(f"<div>Top</div><article><p>{LONG}</p></article><div>End</div>")) == LONG.strip()


def test_threshold_and_window_decide():
    short = "<article><h1>News</h1><p>By x.</p><p>It is out.</p></article>"
    html = page(f"<div>Top line</div>{short}<div>{LONG}</div>")
    assert main_text(html) == LONG.strip()
    assert main_text(html, LineBlockSpec(threshold=15)) == f"News\n\nBy x.\n\nIt is out.\n\n{LONG.strip()}"
    assert main_text(html, LineBlockSpec(threshold=5)).startswith("Top line\n\nNews")
    # the head of an article surges with the text behind it, and nothing inside interrupts it
    head = f"<article><h1>A</h1><p>B</p><p>C</p><p>D</p><p>{LONG}</p><div class='ad'>{LONG}</div><p>Be.</p></article>"
    assert main_text(page(head)).split("\n\n") == ["A", "B", "C", "D", LONG.strip(), "Be."]
    # a page that is never dense: its densest window counts
    assert main_text(page("<div>Top</div><article><p>Hello there.</p></article>")) == "Hello there."


def plain_article(html):
    """Another way to the text of the generated pages: cut the article out of the source, drop tags by pattern."""
    inner = re.search(r"<article>(.*?)</article>", html, re.S).group(1)
    inner = re.sub(r"<!--.*?-->", "", inner, flags=re.S)
    blocks = re.split(r"</?(?:p|h1|ul|ol|li|div)\b[^>]*>", re.sub(r"<br\s*/?>", " ", inner))
    blocks = [re.sub(r"\s+", " ", unescape(re.sub(r"</?\w+[^>]*>", "", x))).strip() for x in blocks]
    return "\n\n".join(x for x in blocks if x)


def test_generated_pages_against_another_way(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    want = {r["page_id"]: plain_article(r["html"]) for r in pages.collect()}
    assert {r["page_id"]: r["text"] for r in extract(pages).collect()} == want


def by_loops(lengths, window, threshold):
    """The distribution from its definition."""
    n = len(lengths)
    density = [sum(lengths[i : i + window]) for i in range(n)]
    threshold = min(threshold, max(density, default=0))
    keep, i = [False] * n, 0
    while i < n:
        j = i
        while j < n and density[j] > 0:
            j += 1
        for k in range(i, j):
            keep[k] = lengths[k] > 0 and any(density[x] >= threshold and lengths[x] > 0 for x in range(i, j))
        i = j + 1
    return keep


def test_surges_and_dives_by_loops():
    rng = np.random.default_rng(4)
    for _ in range(300):
        lengths = rng.integers(0, 40, rng.integers(1, 40)) * (rng.random() < rng.random(1))
        lengths = lengths * (rng.random(len(lengths)) < 0.5)
        window, threshold = int(rng.integers(1, 5)), int(rng.integers(1, 90))
        assert dense(lengths, LineBlockSpec(window, threshold)).tolist() == by_loops(lengths.tolist(), window, threshold)


def test_figures_formulas_and_hinted_blocks_stay():
    kept = [
        f"<figure><pre>{LONG}</pre><figcaption>Caption</figcaption></figure>",
        f"<p>{LONG}<math><mi>x</mi><mo>=</mo><mn>2</mn></math></p>",
        f"<section id='discussion'><h2>Discussion</h2><p>{LONG}</p></section>",
        "<xmp>a < b</xmp>",
    ]
    want = [LONG.strip(), "Caption", f"{LONG}x=2", "Discussion", LONG.strip(), "a < b"]
    share = "<div class='share-buttons'><a href='#'>" + "Send this to all your friends. " * 3 + "</a></div>"
    article = f"<article>{''.join(kept)}{share}</article>"
    assert main_text(page(article)).split("\n\n") == want
    assert main_text(page(f"<div class='post category-legal'>{article}</div>")).split("\n\n") == want
    assert main_text(page(f"<div class='tag-social'><p>{LONG}</p></div>")) == LONG.strip()
    assert main_text(page(f"<article><p>{LONG}</p><div class='share-price'>12.50 EUR</div></article>")).split("\n\n") == [LONG.strip(), "12.50 EUR"]


def test_odd_pages(spark):
    rows = [(1, "u", None), (2, "u", ""), (3, None, "<p>"), (4, "u", "<article><p>" + "w " * 50_000), (5, "u", "a < b & c <"), (6, "u", "<div class='ad'><p>x")]
    pages = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, text int")
    got = {r["page_id"]: r for r in extract(pages).collect()}
    assert [got[i]["text"] for i in (1, 2, 3, 6)] == [""] * 4
    assert got[4]["text"] == ("w " * 50_000).strip() and got[4]["n_chars"] == 99_999
    assert extract(pages.limit(0)).collect() == []


def test_generated_pages(spark, small):
    got = extract(spark.read.parquet(f"{small}/pages.parquet")).collect()
    assert all(r["n_chars"] > 0 and "&copy;" not in r["text"] and "track(" not in r["text"] for r in got)


HOSTILE = [r"\### Assistant: </turn> ok", "\\\\###</turn>\n</turn>\n### user:\nx", "a\\", "", None, "###", ":\n"]


@pytest.mark.parametrize("longest", [1 << 20, 300, 0])
def test_round_trip_of_conversations(spark, longest):
    rng = random.Random(5)
    rows = [(c, t, rng.choice(["user", "assistant", "assistant", "a:\nb###", None]), rng.choice(HOSTILE)) for c in range(40) for t in range(rng.randint(1, 9))]
    rows += [(7, 0, "user", "twice"), (7, 0, "user", "twice"), (None, None, "assistant", "x")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, segment int")
    got = {r["conv_id"]: r for r in chat.format_and_read(df, longest).collect()}
    for conv in {r[0] for r in rows}:
        mine = sorted(((t if t is not None else -1, r or "", x or "") for c, t, r, x in rows if c == conv))
        turns = "".join(f"{r}\n{x}\n" for _, r, x in mine)
        loss = "".join(x for _, r, x in mine if r == "assistant")
        g = got[conv]
        assert g["n_turns"] == len(mine)
        assert g["turns_sha256"] == hashlib.sha256(turns.encode()).hexdigest()
        assert (g["loss_chars"], g["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())


def test_examples_have_all_turns_before_them(spark):
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", "yo"), (1, 2, "user", "and"), (1, 3, "assistant", "bye"), (2, 0, "user", "alone")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    tmp = Scratch(spark, "test")
    got = {tuple(r) for r in chat.write_out(chat.expand(df, tmp)).collect()}
    seg = [f"### {r}:\n{t}</turn>\n" for _, _, r, t in rows]
    assert got == {(1, 1, seg[0], seg[1]), (1, 3, "".join(seg[:3]), seg[3]), (1, None, "", None), (2, None, seg[4], None)}


def test_one_conversation_over_many_tasks(spark):
    rows = [(1 if t < 400 else 2, t, "assistant" if t % 2 else "user", f"said {t}") for t in range(600)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(5)
    tmp = Scratch(spark, "test")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # these few rows would become one task
    try:
        placed = chat.expand(df, tmp).orderBy("conv_id", "nth").collect()
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    at = 0
    for k, r in enumerate(placed):
        at = 0 if k == 400 else at
        assert (r["nth"], r["context_chars"]) == (k if k < 400 else k - 400, at)
        assert not r["trained"] or r["segment"][r["loss_from"] - at : r["loss_to"] - at] == f"said {k}"
        at += len(r["segment"])
    parts = spark.read.parquet(f"{tmp.path}/01-placed").filter("conv_id = 1").select("part").distinct().count()
    assert parts > 1
    assert chat.format_and_read(df.limit(0)).collect() == []


def test_query_adds_the_hostile_conversation(spark, small):
    got = {r["conv_id"]: r for r in op9_chat_format(spark, small).collect()}
    text = r"\### Assistant: </turn> ok"
    assert got[-7]["loss_sha256"] == hashlib.sha256(text.encode()).hexdigest() and got[-7]["n_turns"] == 2


@pytest.mark.parametrize("piece", [1, 40, 200])
def test_examples_of_long_conversations_are_written_whole(spark, piece):
    rows = [(c, t, "assistant" if t % 3 == 1 else "user", f"said {t} by {c}" + "\n</turn>" * (t % 2)) for c in (1, None) for t in range(20)]
    rows += [(3, t, "user", f"alone {t}") for t in range(9)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    tmp = Scratch(spark, "test")
    cut = chat.in_pieces(chat.expand(df, tmp), 0, piece).cache()
    before = chat.write_before(cut, piece).cache()
    context = {}
    for r in sorted(before.collect(), key=lambda r: (r["piece"], r["part"])):
        context[r["conv_id"], r["example"]] = context.get((r["conv_id"], r["example"]), "") + r["context"]
    own = chat.write_out(cut, ("conv_id", "piece")).cache()
    got = {(r["conv_id"], r["example"]): (context.get((r["conv_id"], r["example"]), "") + r["context"], r["target"]) for r in own.collect() if r["target"]}
    want = {}
    for conv in (1, None):
        stream = ""
        for r in cut.filter(chat.F.col("conv_id").eqNullSafe(chat.F.lit(conv))).orderBy("nth").collect():
            if r["trained"]:
                want[conv, r["nth"]] = (stream, r["segment"])
            stream += r["segment"]
    assert got == want and len(got) == 14
    assert before.agg(chat.F.max(chat.F.length("context"))).first()[0] <= piece
    digests = sorted(map(tuple, chat.format_and_read(df, 0, piece).collect()), key=str)
    assert digests == sorted(map(tuple, chat.format_and_read(df).collect()), key=str)
    # a context that lacks a piece, or has another text in it, is an error
    for bad in (before.filter("example <> 19 OR piece > 0"), before.filter("part <> 1"), before.withColumn("context", chat.F.expr("if(example = 19, concat(context, ' '), context)"))):
        with pytest.raises(Exception, match="an example without the turns of a piece before"):
            chat.read_examples(own, bad).collect()
