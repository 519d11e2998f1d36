"""No personal span is lost at the edges of the tagger's windows."""

import random
import re

import numpy as np

from segmatch.llm import pii
from segmatch.llm.tagger import classes

_LETTER = {int(classes(c)[0]): c for c in "@.-+()_%/:#[]\n aA0"}


class Plain:
    """Stands in for the tagger: tags what looks like an address or a run of numbers in the window, and no more."""

    def decode(self, x):
        out = np.zeros(x.shape, np.int64)
        for tags, row in zip(out, x.tolist(), strict=True):
            seen = "".join(_LETTER.get(c, "\0") for c in row)
            for kind, shape in ((0, r"[A-Za-z0-9._%+-]+ ?@ ?[A-Za-z0-9.-]+"), (2, r"[0-9](?:[ -]?[0-9])+")):
                for m in re.finditer(shape, seen):
                    if not tags[m.start() : m.end()].any():
                        tags[m.start()] = 2 * kind + 1
                        tags[m.start() + 1 : m.end()] = 2 * kind + 2
        return out


def test_addresses_of_any_length():
    before = "words of plain text that have neither a figure nor a sign in them and go on for a while, see "
    for local in ("jo", "christopher.jones", "a" * 31 + "." + "b" * 31, "c" * 300):
        for domain in ("example.com", "d" * 70 + ".example.org"):
            value = f"{local} @ {domain}"
            text = f"{before}{value} and more plain words after it, as many as are needed to fill a window"
            (base, every), = pii.find_all(Plain(), [text])
            assert base == [] and every == [(0, len(before), len(before) + len(value))], value


def test_a_window_holds_every_span_that_can_be_added():
    rng = random.Random(4)
    spaced = "-".join("4381893557741609")  # 31 characters
    for value in (spaced, "christopher.jones @ example.com", "x" * 90 + "@" + "y" * 90 + ".com", " ".join("4" * 19)):
        for _ in range(40):
            left = "".join(rng.choice("ab 7@") for _ in range(rng.randrange(90))) + " z, "
            text = left + value + ", z" + "".join(rng.choice("ab 7@") for _ in range(rng.randrange(90)))
            s, e = len(left), len(left) + len(value)
            assert any((at < s or at == 0) and (e < at + w or e == len(text)) for at, w in pii.windows(text)), (text, value)


def test_skipped_windows_add_nothing():
    """The same spans as when every window of every text is decoded, by a trained tagger and by one that tags all it can."""
    rng = random.Random(8)
    pieces = ["plain words", " ", "7", "call 555-123-4567", "jo@example.com", "anna.mariasomebody @ example.com", "10.1.2.3", "4381893557741609", "+1 (555) 123-4567", "4381 8935 5774 1609", ", ", "@", "é" * 9, "x" * 80 + " @ mail.example.org", "12 34"]
    texts = ["".join(rng.choice(pieces) + rng.choice(["", " ", " and then "]) for _ in range(rng.randrange(1, 30))) for _ in range(60)] + ["", "7" * 400, "@" * 200]
    trained = pii.train([], ["plain words of a text without any number in it at all, yes"], extra=700)
    for tagger in (trained, Plain()):
        assert pii.find_all(tagger, texts) == pii.find_all(tagger, texts, every=True)
    assert any(len(b) < len(s) for b, s in pii.find_all(Plain(), texts))


def test_spaced_address_far_from_a_figure():
    trained = pii.train([], ["plain words of a text without any number in it at all, yes"], extra=1200)
    text = "we have written to anna.mariasomebody @ example.com, who has not written back to us yet"
    (_, every), = pii.find_all(trained, [text])
    assert [text[s:e] for k, s, e in every if k == 0] == ["anna.mariasomebody @ example.com"]


def test_runs_of_digits_of_any_length():
    run = "9" * 6000
    assert pii.base_spans(f"{run}.1.2.3 0{'0' * 5000}1.2.3.4") == [(1, 6007, 6007 + 5008)]
    assert not pii.good_ip(f"{run}.1.2.3") and pii.good_ip("0" * 6000 + ".1.2.3") and not pii.good_card(run) and not pii.good_phone("+" + run)
    for tagger in (None, Plain()):
        (base, every), = pii.find_all(tagger, [run])
        assert base == every == []


def test_reconcile_against_a_plain_version():
    rng = random.Random(5)
    text = "call 555-123-4567 or 555-987-6543 or 10.1.2.3 now, 4381893557741609"
    shapes = [(k, s, e) for k in range(4) for s in range(len(text)) for e in range(s + 1, len(text) + 1) if pii.plausible(k, text[s:e])]
    for _ in range(200):
        proposed = [rng.choice(shapes) for _ in range(rng.randrange(12))]
        base = [(2, 51, 67)] if rng.random() < 0.5 else []
        left, taken = set(proposed), list(base)
        while left:
            best = max(left, key=lambda x: (proposed.count(x), x[2] - x[1], -x[1], -x[0]))
            left.remove(best)
            if all(best[2] <= s or best[1] >= e for _, s, e in taken):
                taken.append(best)
        assert pii.reconcile(text, base, proposed) == sorted(taken, key=lambda x: (x[1], x[0]))


def test_emissions_are_those_of_the_training_pass():
    tagger = pii.train([], [], extra=120)
    x = np.array([[int(c) for c in classes("a@b.co 7 + (x)")] + [0, 0]], np.uint8)
    states, _ = tagger._run(x, False)
    assert np.allclose(tagger.emissions(x), states @ tagger.p["out"] + tagger.p["out_bias"], atol=1e-4)
