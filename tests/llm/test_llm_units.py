"""Kernels of the pipeline operators against libraries and brute force."""

import itertools
import math
import random
import weakref
from collections import Counter as Tally

import numpy as np
import pyarrow as pa
import pytest

from segstore.llm import common, embedding_dups, html_text, language_id, near_dups, sampled_pieces, token_counts
from segstore.llm.pieces import SPACE, default_model, vocabulary

MODEL = default_model()


def test_token_counts_equal_the_library():
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    counter, rnd = token_counts.Counter(MODEL), random.Random(1)
    alphabet = " \n\tabcdeing▁éßñ日本🎉<s>0x0A　\x00"
    texts = ["", " ", "\n", "  two  spaces ", "▁▁ x", "a" * 3000, "word " * 500] + ["".join(rnd.choice(alphabet) for _ in range(rnd.randint(0, 40))) for _ in range(800)]
    assert [counter.of_text(t) for t in texts] == [len(lib.encode(t)) for t in texts]


def test_merges_take_the_lowest_rank_first_and_the_leftmost_of_equals():
    assert token_counts.merged("aaa", {"aa": 1}) == ["aa", "a"]
    assert token_counts.merged("abc", {"bc": 1, "ab": 2}) == ["a", "bc"]


def brute_similarity(a: str, b: str) -> bool:
    def shingles(t):
        w = t.encode().lower().split()
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()

    x, y = shingles(a), shingles(b)
    return bool(x) and bool(y) and 100 * len(x & y) >= 75 * len(x | y)


def test_shingle_sets_match_brute_force():
    rnd, known = random.Random(2), near_dups._Hashes()
    words = [f"w{i}" for i in range(40)]
    base = [rnd.choice(words) for _ in range(80)]
    texts = ["", "one", "a b c d", "A B c d", " ".join(base)]
    for _ in range(40):
        t = list(base)
        for _ in range(rnd.randint(0, 6)):
            t[rnd.randrange(len(t))] = rnd.choice(words)
        texts.append(" ".join(t))
    sets = [near_dups.shingle_set(t.encode(), known) for t in texts]
    for i, j in itertools.combinations(range(len(texts)), 2):
        c = len(np.intersect1d(sets[i], sets[j]))
        linked = bool(len(sets[i]) and len(sets[j]) and 100 * c >= 75 * (len(sets[i]) + len(sets[j]) - c))
        assert linked == brute_similarity(texts[i], texts[j])


def test_signatures_within_the_distance_share_a_key():
    """Pigeonhole: at most 31 changed minima of 64 leave a chunk with at most one."""
    rng = np.random.default_rng(3)
    for _ in range(300):
        a = rng.integers(0, 2**32, 64, dtype=np.uint32)
        b = a.copy()
        at = rng.choice(64, 31, replace=False)
        b[at] ^= rng.integers(1, 2**16, 31).astype(np.uint32)
        far = (near_dups.signature(a).view("<u2") != near_dups.signature(b).view("<u2")).reshape(16, 4)
        assert far.sum() == 31 and far.sum(axis=1).min() <= 1


def test_html_keeps_the_article_only():
    page = """<html><head><title>T</title><script>var x="<p>no</p>";</script></head><body><nav><a href=/>menu item</a></nav>
    <div class="cookie-notice"><p>We use cookies on this site and more words here.</p></div><article><header><h1>Head &amp; line</h1></header>
    <p>First <b>bold</b>&nbsp;text<br>more.</p><div class="ad"><p>Buy now a lot of things.</p></div><p>Short.</p></article>
    <aside><p>Side words that are several.</p></aside><form><label>Name</label></form><div id="comments"><p>A reader said something here.</p></div><footer>&copy; x</footer></body></html>"""
    assert html_text.main_text(page) == "Head & line\nFirst bold text more.\nShort."
    assert html_text.main_text(None) == "" and html_text.main_text("") == "" and html_text.main_text("<<<>") is not None
    assert html_text.main_text("<p>" + "word " * 60 + "</p><ul><li><a href=x>a link</a></li></ul>") == ("word " * 60).strip()


def test_html_keeps_text_that_only_looks_hidden():
    words = "These are several words of the main text of this page, and more of them."
    for attributes in ('style="overflow:hidden"', 'class="overflow-hidden"', 'aria-hidden="false"', "data-hidden=hidden"):
        assert html_text.SIDE not in html_text.kinds_of("div", f" {attributes}"), attributes
    for attributes in ("hidden", 'hidden=""', 'class="x" hidden', "aria-hidden=true", 'style="display: none"'):
        assert html_text.SIDE in html_text.kinds_of("div", f" {attributes}"), attributes
    page = f"<html><head><title>T</title><script>'<p>no</p>'</script><body><article><p>{words}</p></article></body></html>"
    assert html_text.main_text(page) == words
    assert html_text.main_text(f'<article><p><svg width="1/2" x=">"/>{words}</p><p><svg><path d="x"/><text>no</text></svg>{words}</p></article>') == f"{words}\n{words}"


def test_html_tree_on_pages_it_has_not_seen():
    x, y = html_text.labelled_blocks(html_text.labelled_pages(60, 99))
    tree = html_text.default_tree()
    assert np.mean([html_text.decide(tree, r) == t for r, t in zip(x, y)]) > 0.98


def test_forward_backward_against_enumeration():
    rng = np.random.default_rng(4)
    scores, start, step = rng.normal(size=(7, 3)), rng.normal(size=3), rng.normal(size=(3, 3))
    lengths = np.array([4, 3])
    p, first, pair, norm = language_id.forward_backward(scores, lengths, start, step, transitions=True)
    want, z_total, at = np.zeros((7, 3)), 0.0, 0
    for n in lengths:
        paths = {}
        for path in itertools.product(range(3), repeat=int(n)):
            s = start[path[0]] + sum(scores[at + i, t] for i, t in enumerate(path)) + sum(step[a, b] for a, b in itertools.pairwise(path))
            paths[path] = math.exp(s)
        z = sum(paths.values())
        z_total += math.log(z)
        for path, w in paths.items():
            for i, t in enumerate(path):
                want[at + i, t] += w / z
        at += int(n)
    assert np.allclose(p, want) and np.isclose(pair.sum(), 5) and np.isclose(first.sum(), 2)
    assert np.isclose(norm, z_total)


def test_texts_are_labelled_in_bounded_groups(monkeypatch):
    rnd, longest = random.Random(6), []
    text = lambda n: " ".join("".join(rnd.choice("aeikl") for _ in range(rnd.randint(1, 6))) for _ in range(n))
    model = language_id.train([(text(60), label) for label in ("x", "y") for _ in range(5)], sequences=20, turns=3)
    lab, inner = language_id.Labeller(model), language_id.forward_backward
    texts = [None, "", "12"] + [text(rnd.randint(1, 80)) for _ in range(400)] + [text(3000), None]
    want = lab.shares(texts)
    monkeypatch.setattr(language_id, "TOGETHER", 4000)
    monkeypatch.setattr(language_id, "forward_backward", lambda scores, sizes, *a: longest.append((len(scores), len(sizes))) or inner(scores, sizes, *a))
    got = lab.column(pa.array(texts))
    assert [g[0] for g in got] == [w[0] for w in want] and np.allclose([g[1] for g in got], [w[1] for w in want])
    assert longest[0] == (3000, 1) and max(n for n, _ in longest[1:]) <= 2000 and len(longest) < 30
    assert lab.column(pa.array([], pa.string())) == []


def test_a_worker_keeps_one_thing():
    made, alive = [], lambda: [x for x in made if x() is not None]

    class Large:
        def __init__(self):
            assert not alive()
            made.append(weakref.ref(self))

    assert common.kept_by_worker(("a", 1), Large) is common.kept_by_worker(("a", 1), Large)
    sampled_pieces.known_lattices(MODEL, 1.0)
    assert not alive()
    assert isinstance(common.kept_by_worker(("b", 1), Large), Large) and len(made) == 2


def test_what_a_worker_keeps_goes_when_told():
    class Large:
        pass

    kept = weakref.ref(common.kept_by_worker(("c", 1), Large))
    assert kept() is not None
    common.nothing_kept()
    assert kept() is None


def test_language_of_code_switched_words():
    rnd = random.Random(5)
    sounds = {"aa": "ba ka la ma na".split(), "oo": "bo ko lo mo no".split()}
    text = lambda k, n: " ".join("".join(rnd.choice(sounds[k]) for _ in range(3)) for _ in range(n))
    model = language_id.train([(text(k, 80), k) for k in sounds for _ in range(20)], sequences=60)
    lab = language_id.Labeller(model)
    mixed = language_id.words_of(text("aa", 15) + " " + text("oo", 15))
    got = [model.labels[i] for i in lab.words([mixed])[0].argmax(axis=1)]
    assert sum(g == t for g, t in zip(got, ["aa"] * 15 + ["oo"] * 15)) >= 28
    assert lab.shares([None, "", "12 ² !!", text("oo", 30)])[:3] == [("und", 0.0)] * 3
    assert lab.shares([text("oo", 30)])[0][0] == "oo" and language_id.train([]) is None


def _all_ways(units, text):
    marked = SPACE + text.replace(" ", SPACE)

    def rec(i):
        if i == len(marked):
            yield (), 0.0
        for e in range(i + 1, min(len(marked), i + 16) + 1):
            w = units.weight.get(marked[i:e])
            if w:
                for s, lp in rec(e):
                    yield (units.id[marked[i:e]], *s), lp + math.log(w)

    ways = dict(rec(0))
    z = math.log(sum(map(math.exp, ways.values())))
    return {s: lp - z for s, lp in ways.items()}


def test_sampled_segmentations_without_replacement():
    units, n, text = sampled_pieces.Units(MODEL, 0.3), 4000, "the in"
    truth = _all_ways(units, text)
    batch = sampled_pieces.Batch(units, [text] * n)
    ways, valid, kappa = sampled_pieces.sample(batch, np.arange(n, dtype=np.uint64), 3)
    flat = [u for _ in range(n) for u in token_counts.UNITS.findall(SPACE + text.replace(" ", SPACE))]
    first, estimate = Tally(), Tally()
    for r in range(n):
        got = [tuple(sampled_pieces.ids_of(batch, w, r, byte=units.byte, unit_text=flat)) for w in ways]
        assert len(set(got)) == 3
        for w, s in zip(ways, got):
            assert abs(w.logp[r] - truth[s]) < 1e-9
            estimate[s] += math.exp(truth[s]) / -math.expm1(-math.exp(w.logp[r] - kappa[r])) / n
        first[got[0]] += 1
    for s, lp in truth.items():
        p = math.exp(lp)
        assert abs(first[s] / n - p) < 5 * math.sqrt(p / n) + 2e-3
    assert abs(sum(estimate.values()) - 1) < 0.05


@pytest.mark.parametrize("text", ["", "x", "a  b\n\nc é日本🎉", "The quick <s> brown\tfox" * 20])
def test_every_sample_decodes_to_its_text(text):
    units = sampled_pieces.Units(MODEL, 1.0)
    batch = sampled_pieces.Batch(units, [text])
    ways, valid, _ = sampled_pieces.sample(batch, np.array([9], np.uint64), 4)
    flat = token_counts.UNITS.findall(SPACE + text.replace(" ", SPACE)) if text else []
    got = [tuple(sampled_pieces.ids_of(batch, w, 0, byte=units.byte, unit_text=flat)) for w, v in zip(ways, valid) if v[0]]
    assert got and len(set(got)) == len(got)
    assert all(sampled_pieces.decode(list(g), MODEL) == text for g in got)


def test_vocabulary_reader():
    v = vocabulary(MODEL)
    assert len(v.pieces) == 32000 and v.dummy_prefix and not v.squeeze and len(v.byte_id) == 256


def test_unit_rows():
    x = embedding_dups._matrix([np.array([3, 4], np.float32).tobytes()])
    assert np.allclose(x, [[0.6, 0.8]])


def test_plain_spacing_splits_like_the_pattern():
    rnd = random.Random(7)
    for _ in range(3000):
        t = "".join(rnd.choice("ab \n\t▁é") for _ in range(rnd.randint(0, 12)))
        assert sampled_pieces.units_of(t) == (token_counts.UNITS.findall(SPACE + t.replace(" ", SPACE)) if t else []), repr(t)


def test_samples_do_not_depend_on_the_batch():
    units, texts = sampled_pieces.Units(MODEL, 0.5), ["first text here", "second one\nwith lines", "third"]
    seeds = np.array([5, 6, 7], np.uint64)

    def drawn(order):
        batch = sampled_pieces.Batch(units, [texts[i] for i in order])
        ways, _, kappa = sampled_pieces.sample(batch, seeds[list(order)], 3)
        return {i: ([tuple(batch.piece[w.edge[w.begin[r] : w.begin[r + 1]]]) for w in ways], round(float(kappa[r]), 9)) for r, i in enumerate(order)}

    alone = {i: drawn((i,))[i] for i in range(3)}
    assert drawn((0, 1, 2)) == alone == drawn((2, 0, 1))


def test_rare_characters_do_not_underflow_or_reach_other_texts():
    units = sampled_pieces.Units(MODEL, 1.0)
    texts = ["\U0001d400" * 20 + "hello", "plain words after it"]
    batch = sampled_pieces.Batch(units, texts)
    assert np.isfinite(batch.cum).all()
    ways, valid, kappa = sampled_pieces.sample(batch, np.array([3, 4], np.uint64), 2)
    assert all(np.isfinite(w.logp).all() for w in ways) and np.array(valid)[1].all() and np.isfinite(kappa).all()
    alone, _, one = sampled_pieces.sample(sampled_pieces.Batch(units, texts[1:]), np.array([4], np.uint64), 2)
    assert [w.logp[1] for w in ways] == [w.logp[0] for w in alone] and kappa[1] == one[0]


def test_encoding_equals_the_library_on_whole_texts():
    rnd, coder = random.Random(8), sampled_pieces.Encoder(MODEL)
    texts = ["", " ", "\n", "a\n\nb", "  x", *["".join(rnd.choice("ab de\n\t▁é日🎉<>0") for _ in range(rnd.randint(0, 30))) for _ in range(800)]]
    whole = coder.lib.encode(texts)
    split = [sampled_pieces.units_of(t) for t in texts]
    assert [list(itertools.chain.from_iterable(coder.encode(us))) for us in split] == whole
    for t, us, ids in zip(texts, split, whole):
        n, fine = coder.measure(us) if us else (np.zeros(0), np.ones(0, bool))
        assert n.sum() == len(ids) and (fine.all() and SPACE not in t) == (coder.lib.decode(ids) == t), repr(t)


def test_html_tree_uses_neighbours_and_needs_them():
    def used(tree):
        return set() if isinstance(tree, int) else {tree[0]} | used(tree[2]) | used(tree[3])

    assert used(html_text.default_tree()) & {10, 11, 12, 13} and {0, 1} <= used(html_text.default_tree())
    x, y = html_text.labelled_blocks()
    far, truth = html_text.labelled_blocks(html_text.labelled_pages(90, 99))
    right = lambda tree, rows: np.mean([html_text.decide(tree, r) == t for r, t in zip(rows, truth)])
    full = right(html_text.default_tree(), far)
    x[:, 10:14], far[:, 10:14] = 0, 0
    assert full > 0.98 and right(html_text.grow(x, y), far) < full - 0.02


def test_html_odd_markup_loses_no_article_and_takes_linear_time():
    import time

    words = "These are several words of the main text of this page, and more of them are here to make a paragraph."
    for page in (f'<div class="content with-sidebar"><p>{words}</p></div>', f'<div class="post no-comments"><p>{words}</p></div>', f"<svg><article><p>{words}</p></article>", f"<script>var x;<body><article><p>{words}</p></article>", f"<article><p class=ad>buy<p>{words}</article>"):
        assert html_text.main_text(page) == words, page
    for page in ("<a '" * 1_250_000, "<a '>'" * 500_000, "<svg>" * 500_000, "<script>" * 500_000):
        start = time.process_time()
        html_text.blocks(page)
        assert time.process_time() - start < 10


def test_lattices_that_forget_give_the_same():
    rnd, units, coder = random.Random(1), sampled_pieces.Units(MODEL, 1.0), sampled_pieces.Encoder(MODEL)
    texts = ["".join(rnd.choice("abc de\n▁é日🎉z") for _ in range(rnd.randint(0, 60))) for _ in range(200)]
    large, small = sampled_pieces.Lattices(units, coder), sampled_pieces.Lattices(units, coder, kept=2000)
    for a in range(0, 200, 20):
        out = []
        for lattices in (large, small):
            batch = sampled_pieces.Batch(lattices, texts[a : a + 20])
            ways, _, kappa = sampled_pieces.sample(batch, np.arange(a, a + 20).astype(np.uint64), 3)
            flat = [[x.tolist() for x in sampled_pieces.laid_out(batch, w, units.byte)] for w in ways]
            out.append((flat, kappa.tolist(), batch.count[batch.type].tolist(), batch.fine[batch.type].tolist()))
        assert out[0] == out[1]
        ids = sampled_pieces.laid_out(batch, ways[0], units.byte)
        assert all(ids[2][ids[1][r] : ids[1][r + 1]].tolist() == sampled_pieces.ids_of(batch, ways[0], r, byte=units.byte, unit_text=batch.flat) for r in range(20))


def test_the_most_used_lattices_stay():
    rnd = random.Random(3)
    words = ["▁" + "".join(rnd.choice("abcdefgh") for _ in range(6)) for _ in range(400)]
    hot = words[::40]
    lattices = sampled_pieces.Lattices(sampled_pieces.Units(MODEL, 1.0), kept=2000)
    lattices.types_of(words * 2 + hot * 5)
    assert lattices.edges > 4000
    lattices.types_of(["▁new"])
    assert set(hot) < set(lattices.names) and 500 < lattices.edges <= 1100


def test_words_without_marks_are_measured_together():
    coder = sampled_pieces.Encoder(MODEL)
    units = ["The", "\n", "Éeuxch", "▁▁▁", "▁two", "▁", "x中\U0001f600y", "<0x0A>", "▁\U0001f600"]
    count, fine = coder.measure(units)
    assert count.tolist() == [len(ids) for ids in coder.encode(units)] and fine.all()


def test_short_units_are_merged_as_the_library_does():
    rnd, units, coder = random.Random(9), sampled_pieces.Units(MODEL, 1.0), sampled_pieces.Encoder(MODEL)
    names = [p for p, *_ in vocabulary(MODEL).pieces if 1 < len(p) < 12 and "\n" not in p]
    some = ["\n", "▁", "▁" * 9, "▁\U0001f600", "<0x0A>", "\0", "a" * sampled_pieces.SHORT, "▁" + "ab" * 15]
    some += ["▁" + "".join(rnd.choice("aeinrstlß日🎉") for _ in range(rnd.randint(1, 30))) for _ in range(1500)]
    some += ["".join(rnd.choice(names) for _ in range(rnd.randint(1, 4))).replace(SPACE, "")[:30] or "x" for _ in range(1500)]
    count, fine = units.merge(some)
    assert count.tolist() == [len(ids) for ids in coder.encode(some)] and fine.all()
    assert count.tolist() == [len(coder._own(u)) for u in some]
    assert units.merge(["a\ud800", "b"])[1].tolist() == [False, True]


def test_lattices_do_not_depend_on_what_is_built_beside():
    rnd, units = random.Random(10), sampled_pieces.Units(MODEL, 1.0)
    some = ["".join(rnd.choice("abcdefin▁é日") for _ in range(rnd.choice((1, 2, 5, 9, 40)))) for _ in range(150)] + ["x" * 3000, "日" * 900, "re"]
    counts, cum, piece = units.build(some)
    alone = [units.build([u]) for u in some]
    assert counts.tolist() == np.concatenate([a[0] for a in alone]).tolist() and piece.tolist() == np.concatenate([a[2] for a in alone]).tolist()
    assert np.allclose(cum, np.concatenate([a[1] for a in alone]), rtol=1e-12, atol=0) and np.isfinite(cum).all() and cum.min() > 0
