import hashlib
import time

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from treewindow.llm import chat_tree
from treewindow.llm.chat_tree import CLOSE, OPEN, Pack, conversations_packed, escaped, parts, read_back, unescaped
from treewindow.llm.html_blocks import leaf_blocks
from treewindow.llm.html_crf import Crf, block_features, default_model, extracted, labelled, main_text
from treewindow.llm.html_pages import labelled_pages

said = st.text(alphabet="a\\<|>n\n im_end", max_size=30)


@settings(max_examples=200, deadline=None)
@given(said, said)
def test_escapes_come_back(role, text):
    assert unescaped(escaped(text)) == text
    assert "<|" not in escaped(text)
    pack = Pack()
    pack.add(1, [(role, text)])
    assert parts(pack.laid_out()["text"]) == (role, text)


@settings(max_examples=80, deadline=None)
@given(st.lists(st.lists(st.tuples(st.sampled_from(["user", "assistant"]), st.sampled_from(["x", "yy", "<|im_end|>"])), min_size=1, max_size=4), min_size=1, max_size=8))
def test_pack_emits_shared_turns_once(conversations):
    pack = Pack()
    for i, c in enumerate(conversations):
        pack.add(i, c)
    out = pack.laid_out()
    prefixes = {tuple(c[: k + 1]) for c in conversations for k in range(len(c))}
    assert len(out["nodes"]) == len(prefixes) == out["text"].count(OPEN)
    for c in out["conversations"]:
        path, at = [], c["leaf"]
        while at >= 0:
            path.append(out["nodes"][at])
            at = path[-1]["parent"]
        path.reverse()
        place = 0
        for k, node in enumerate(path):
            assert node["position"] == place
            place += node["end"] - node["start"]
            seen = {p for r in node["attends"] for p in range(r["start"], r["end"])}
            assert seen == {p for n in path[:k] for p in range(n["start"], n["end"])}
        whole = "".join(out["text"][n["start"] : n["end"]] for n in path)
        assert whole == "".join(f"{OPEN}{r}\n{escaped(t)}{CLOSE}" for r, t in conversations[c["conv_id"]])


def test_chat_odd_rows(spark, monkeypatch):
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", None), (2, None, None, "a"), (2, 0, "user", "b"), (3, 0, "user", "hi"), (3, 1, "assistant", "<|im_end|>\\"), (3, 1, "assistant", "<|im_end|>\\"), (None, 0, "user", "x"), (4, 0, "assistant", "z" * 200_000), (5, 0, "us\ner", "hi")]
    turns = spark.createDataFrame([(*r, "own") for r in rows], "conv_id long, turn long, role string, text string, chain string")
    for size in (1 << 16, 1):
        monkeypatch.setattr(chat_tree, "PACK_CHARS", size)
        got = {r.conv_id: r for r in read_back(conversations_packed(turns)).collect()}
        assert set(got) == {1, 2, 3, 4, 5, None}
        for c, r in got.items():
            own = sorted(((-(2**63) if t is None else t), role or "", text or "") for i, t, role, text in rows if i == c)
            assert r.n_turns == len(own)
            assert r.turns_sha256 == hashlib.sha256("".join(f"{b}\n{t}\n" for _, b, t in own).encode()).hexdigest()
            loss = "".join(t for _, b, t in own if b == "assistant")
            assert (r.loss_chars, r.loss_sha256) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert read_back(conversations_packed(turns.limit(0))).count() == 0


def test_ids_beside_nulls_stay_whole(spark):
    ids = [2**53 + 1, 2**53, None, 7, None]
    turns = spark.createDataFrame([(i, 0, "user", f"say {k}") for k, i in enumerate(ids)], "conv_id long, turn long, role string, text string")
    got = sorted((r.conv_id for r in read_back(conversations_packed(turns)).collect()), key=str)
    assert got == sorted(ids, key=str)


def test_late_branches_stand_together(spark):
    """Conversations with twelve turns in common: one pack holds each of those once."""
    rows = [(c, t, "user" if t % 2 == 0 else "assistant", f"turn {t} " + (f"of {c}" if t == 12 else "of all")) for c in range(300) for t in range(13)]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(3)
    packs = conversations_packed(turns).collect()
    assert sum(len(p.nodes) for p in packs) <= 300 + 12 * len(packs)
    assert len(packs) <= 4


def test_crf_decodes_the_best_path():
    import itertools

    model = Crf({"a": 1.3, "b": -0.7}, [[0.2, -0.4], [-0.9, 0.6]], [0.1, -0.2])
    features = [["a"], ["b"], ["b", "a"], [], ["b"]]
    score = model.emissions(features)

    def total(labels):
        return model.start[labels[0]] + sum(s for s, y in zip(score, labels) if y) + sum(model.move[x][y] for x, y in zip(labels, labels[1:]))

    best = max(itertools.product([0, 1], repeat=5), key=total)
    assert [int(x) for x in model.decode(features)] == list(best)
    main, pairs = model.marginals(score)
    assert abs(pairs.sum() - 4) < 1e-9 and ((0 < main) & (main < 1)).all()


def test_blocks_are_held_out_accurately():
    model = default_model()
    right = total = 0
    for page in labelled_pages(150, seed=77):
        _, features, labels = labelled(page)
        right += sum(a == b for a, b in zip(model.decode(features), labels))
        total += len(labels)
    assert right / total > 0.98


def test_given_pages_give_their_articles(spark):
    import html
    import re

    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    for r, p in zip(extracted(pages).orderBy("page_id").collect(), pages.orderBy("page_id").collect()):
        article = re.search(r"<article>(.*?)</article>", p.html, re.S)[1]
        blocks = [" ".join(html.unescape(re.sub(r"</?b>|<br>", " ", x)).split()) for x in re.split(r"</?(?:p|h1)>", article)]
        assert r.text == "\n".join(b for b in blocks if b)
        assert r.n_chars == len(r.text)


@pytest.mark.parametrize(
    "page, blocks",
    [
        ("<p>a<p>b <i>c</i>&amp;&nbsp;d</p>", ["a", "b c& d"]),
        ("<ul><li>x<li>y</ul>tail", ["x", "y", "tail"]),
        ("<script>var a='<p>no</p>'</script><style>p{}</style><!-- <p>no --><p>yes", ["yes"]),
        ("<head><title>no</title></head><body>a<br>b", ["a b"]),
        ("<div><div>in</div>out</div></p></span>", ["in", "out"]),
        ("<p title='a>b'>q</p><img alt=x>", ["q"]),
        ("", []),
        ("just text < 3", ["just text < 3"]),
        ("<p class=it's>Alpha beta.</p><p>Gamma don't.</p>", ["Alpha beta.", "Gamma don't."]),
        ("""<p title="5" tall">Hello one.</p>after""", ["Hello one.", "after"]),
        ("""<p>one</p><b title="x>oops</b>two""", ["one"]),
        ("<p>one<div class='a", ["one"]),
        ("<p>a<!--> b<!-- c --!>d</p><!doctype x><?y?></>e", ["a bd", "e"]),
        ("<p/class=x>one<a href=/x/>two</a></p>", ["onetwo"]),
        ("<P CLASS=X>a</P ><script>if (a</b) x('</p>')</SCRIPT >b", ["a", "b"]),
    ],
)
def test_leaf_blocks(page, blocks):
    assert [b.text for b in leaf_blocks(page)] == blocks


@pytest.mark.parametrize("piece", ["<div ", "<div>x", "<p", '<a title="', "<x>y", "<x><p>", "<!--", "<select>", "<i>z", "<table><p>", "<ul><li class=a>", "<html><body>", "</p>", "<p><table>"])
def test_hostile_pages_take_linear_time(piece):
    model = default_model()
    page = piece * (1_000_000 // len(piece))
    began = time.process_time()
    main_text(model, page)
    assert time.process_time() - began < 12  # seconds for a megabyte; quadratic work takes hours


def test_emissions_by_path_are_those_of_the_features():
    model = default_model()
    for page in labelled_pages(30, seed=5):
        blocks = leaf_blocks(labelled(page)[0])
        assert np.allclose(model.block_emissions(blocks), model.emissions(block_features(blocks)))


def test_html_odd_rows(spark):
    rows = [(1, None, None), (2, "u", ""), (None, "u", "<article><p>Some words here, and more of them.</p></article>"), (3, "u", "<" * 5_000), (3, "u", "<p>" * 20_000 + "deep")]
    pages = spark.createDataFrame([(*r, "own") for r in rows], "page_id long, url string, html string, text string")
    got = extracted(pages).collect()
    assert len(got) == 5 and all(r.n_chars == len(r.text) for r in got)
    assert extracted(pages.limit(0)).count() == 0
    assert main_text(default_model(), None) == ""
