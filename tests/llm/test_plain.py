"""Parts that need no session: exact round trips and brute force."""

import random

import numpy as np
import pytest

from focalrules.llm import html_density, mixing, order_minhash, quality, token_counts, toxicity


def model():
    from focalrules import _tokenizer_assets
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=str(_tokenizer_assets.path("piece_bpe_32k.model")))


def test_models_with_other_rules_for_spaces_get_whole_texts():
    class Other:
        """Drops spaces at the ends, as models that don't keep extra spaces do."""

        def __init__(self, inner):
            self.inner = inner

        def __getattr__(self, name):
            return getattr(self.inner, name)

        def encode(self, text, **how):
            return self.inner.encode(text.strip() if isinstance(text, str) else text, **how)

    assert not token_counts.splits_at_spaces(Other(model()))


def test_long_pretokens_are_not_kept():
    lengths = token_counts._Lengths(model(), {}, 10_000)
    lengths.learn({"x" * 1000, "short"})
    assert lengths["x" * 1000] > 1
    lengths.learn({"other"})
    assert "x" * 1000 not in lengths and "short" in lengths


def test_pretokens_are_independent():
    whole = model()
    lengths = token_counts._Lengths(whole, {}, 10_000)
    assert token_counts.splits_at_spaces(whole)
    rng = random.Random(0)
    pieces = ["a", "the", " ", "  ", "\n", "▁", "é", "<s>", "</s>", "<unk>", "中", "😀", "\x00", "\t", "ing", "<0x0A>"]
    for text in ["", " ", "  ", "a ", *("".join(rng.choice(pieces) for _ in range(rng.randint(0, 14))) for _ in range(3000))]:
        tokens = token_counts.pretokens(text)
        lengths.learn(set(tokens))
        assert sum(lengths[x] for x in tokens) == len(whole.encode(text)), repr(text)


P = "<p>" + "Long readable words of an article about things and more. " * 6 + "</p>"


@pytest.mark.parametrize(
    "page, text",
    [
        (None, ""),
        ("", ""),
        ("plain &amp; simple", "plain & simple"),
        ("<p>one<p>two <b>x</b>\n y", "one\ntwo x y"),
        ("<script>var a='<p>no</p>'</script><p>yes</p><!-- no -->", "yes"),
        ("<nav><a href=1>m</a></nav><article><h1>T</h1><p>Body.</p></article><footer>f</footer>", "T\nBody."),
        ("<table><tr><td>a<td>b<tr><td>c</table>", "a\nb\nc"),
    ],
)
def test_main_text(page, text):
    assert html_density.main_text(page) == text


def test_main_text_leaves_the_rest_of_a_page():
    page = f"<body><div id=menu><a href=1>a</a><a href=2>b</a><a>c</a></div><div><h2>Title here</h2><div>{P}{P}</div></div><form>F</form><div class=comments>{P}{P}{P}</div><aside>S</aside></body>"
    lines = html_density.main_text(page).split("\n")
    assert lines[0] == "Title here" and len(lines) == 3 and not any(x in lines for x in ("F", "S"))


def test_deep_pages_do_not_overflow():
    assert html_density.main_text("<div>" * 5000 + "x" + "</div>" * 5000) == "x"


def edit_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a):
        new = [i + 1]
        for j, y in enumerate(b):
            new.append(min(row[j] + (x != y), row[j + 1] + 1, new[-1] + 1))
        row = new
    return row[-1]


def test_banded_distance_is_the_edit_distance():
    rng = random.Random(3)
    for _ in range(4000):
        a = [rng.choice("abcd") for _ in range(rng.randint(0, 12))]
        b = [rng.choice("abcd") for _ in range(rng.randint(0, 12))] if rng.random() < 0.5 else [x for x in a if rng.random() < 0.9]
        most = rng.randint(0, 8)
        assert order_minhash.banded_distance(a, b, most) == min(edit_distance(a, b), most + 1)


def test_sketches_see_order_and_occurrence():
    seeds = np.arange(1, 65, dtype=np.uint64)
    words = np.arange(100, 160, dtype=np.uint64)
    near, swapped = words.copy(), np.concatenate([words[30:], words[:30]])
    near[30] = 7
    base = order_minhash.sketch(words, seeds)
    assert (base == order_minhash.sketch(near, seeds)).mean() > 0.6
    assert (base == order_minhash.sketch(swapped, seeds)).mean() < (base == order_minhash.sketch(near, seeds)).mean()
    again = np.concatenate([words, words[:3]])  # repeats don't change the hashes of first occurrences
    assert (base == order_minhash.sketch(again, seeds)).mean() > 0.6
    assert len(order_minhash.sketch(words[:0], seeds)) == 0 and len(order_minhash.sketch(words[:1], seeds)) == 64


def test_targets_are_capped_and_reshared():
    sizes, weights = {"a": 10, "b": 1000, "c": 500}, {"a": 3, "b": 1, "c": 2}
    t = mixing.capped_targets(sizes, weights)
    assert t["a"] == 20 and all(t[s] <= 2 * n + 1e-9 for s, n in sizes.items())
    assert abs(sum(t.values()) - 1.5 * 1510) < 1e-6
    assert mixing.cyclic_weights([None, "b", "a", "c"]) == {"a": 3, "b": 1, "c": 2, None: 3}
    assert mixing.capped_targets({}, {}) == {} and mixing.capped_targets({"a": 0}, {"a": 3}) == {"a": 0}


def test_flow_is_of_least_cost():
    # pattern 0 may serve both sources, pattern 1 only the second: repeats are only used when all else is
    flow = mixing.min_cost_flow([100, 50], [(0, 0), (0, 1), (1, 1)], [100, 50], [0, 1])
    assert flow == {(0, 0): 100, (1, 1): 50}
    flow = mixing.min_cost_flow([100, 50], [(0, 0), (0, 1), (1, 1)], [120, 80], [0, 1])
    assert sum(flow.values()) == 200 and sum(n for (p, _), n in flow.items() if p == 1) <= 100
    assert sum(n for (_, s), n in flow.items() if s == 0) == 120


def test_folding():
    tokens = toxicity.fold("Ｉｄíöt  TRА$H 1d10t l0ser 2024 11!")
    assert toxicity.readings(tokens) == (" idiot trash idiot loser 2024 11 ", " idiot trash ldlot loser 2024 11 ")
    assert toxicity.readings(["plain"]) == (" plain ",)


def test_a_phrase_with_a_digit_one_is_still_an_exception():
    lexicon = toxicity.Lexicon({" trash ": 3.0, " loser ": 2.0}, ["trash bin"])
    assert lexicon.matched(toxicity.fold("a tr4sh b1n")) == 0.0 and lexicon.matched(toxicity.fold("a 1oser in tr4sh")) == 5.0


def test_exceptions_are_learned_from_clean_texts():
    clean = [f"the scum line of pond {i} is low" for i in range(40)] + [f"nothing here {i}" for i in range(400)]
    toxic = [f"you scum you {i}" for i in range(60)]
    lexicon = toxicity.learn_lexicon(clean + toxic, [0] * 440 + [1] * 60, least=1.0, exceptions=())
    assert "scum line" in lexicon.exceptions and lexicon.matched(["scum", "line"]) == 0.0 < lexicon.matched(["you", "scum"])


def test_lexicon():
    rng = random.Random(1)
    clean = [" ".join(rng.choice(["sun", "moon", "river", "stone", "cloud"]) for _ in range(30)) for _ in range(300)]
    toxic = [x + " you idiot" for x in clean[:60]]
    lexicon = toxicity.learn_lexicon(clean + toxic, [0] * 300 + [1] * 60)
    assert lexicon.score("what an 1d10t of the river") > 0.5 > lexicon.score("the idiot proof river of sun") and lexicon.score("") < 0.5
    assert toxicity.learn_lexicon(["x"], [0]).score("x") < 0.5 and toxicity.learn_lexicon([], []).score("x") == 0.5


def test_ftrl_separates():
    hashes, rng = quality._Hashes(), random.Random(2)
    good = [" ".join(rng.choice(["calm", "clear", "plain", "words"]) for _ in range(20)) for _ in range(100)]
    bad = [x.replace("calm", "calm$$$") + " !!!" for x in good]
    m = quality.Ftrl(1 << quality.BITS)
    for _ in range(3):
        for x, y in zip(good + bad, [1] * 100 + [0] * 100):
            m.learn(*quality._values(quality.features(x, hashes)), y)
    w = m.weights()
    score = lambda x: float(w[0] + w[(f := quality.features(x, hashes))[1:]].sum() / max(len(f) - 1, 1) ** 0.5)
    assert min(map(score, good)) > max(map(score, bad)) and len(quality.features("", hashes)) == 1
