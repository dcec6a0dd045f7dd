"""Written-out signs: the pre-check lets through all that the rules accept."""

import random

import pytest

from chronopane.llm import pii_spans as pii


def found(text):
    return [(k, text[a:b]) for k, a, b, base in pii.spans(text) if not base]


@pytest.mark.parametrize(
    "text, kind, part",
    [
        ("mail john_at_example_dot_com now", "email", "john_at_example_dot_com"),
        ("host 192_dot_168_dot_1_dot_10 is up", "ip", "192_dot_168_dot_1_dot_10"),
        ("mail john at example.com now", "email", "john at example.com"),
        ("mail john_at_example.com, a dot and more", "email", "john_at_example.com"),
        ("mail look_at_me at example dot com now", "email", "look_at_me at example dot com"),
        ("call plus 15551234567 ok", "phone", "plus 15551234567"),
        ("mail joe@ example.com now", "email", "joe@ example.com"),
    ],
)
def test_signs_said(text, kind, part):
    assert (kind, part) in found(text)
    assert part not in pii.redacted(text)


@pytest.mark.parametrize(
    "text, kind, part",
    [
        ("host one nine two dot one six eight dot zero dot one is up", "ip", "one nine two dot one six eight dot zero dot one"),
        ("host one_nine_two_dot_1_6_8_dot_oh_dot_seven.", "ip", "one_nine_two_dot_1_6_8_dot_oh_dot_seven"),
        ("host 10 dot zero [dot] 0.five", "ip", "10 dot zero [dot] 0.five"),
        ("mail anna dot k at poczta dot pl", "email", "anna dot k at poczta dot pl"),
        ("mail john at example dot xyz, please", "email", "john at example dot xyz"),
        ("mail olle_at_post_dot_example_dot_se now", "email", "olle_at_post_dot_example_dot_se"),
        ("mail john at example dot com dot then we go", "email", "john at example dot com"),
    ],
)
def test_short_groups_and_last_labels(text, kind, part):
    assert (kind, part) in found(text)
    assert part not in pii.redacted(text)


@pytest.mark.parametrize("text", ["one one nine two dot one dot two dot three", "one nine two dot nine nine nine dot zero dot one", "we met at home dot and then", "one dot two dot three"])
def test_groups_that_are_no_address(text):
    assert pii.spans(text) == []


def test_said_in_linear_time():
    for t in ("one " * 100_000, "one dot " * 50_000, "a at b dot " * 40_000, "a_at_" * 60_000, "1 dot " * 60_000):
        pii.spans(t)


def test_unrelated_words_change_nothing():
    assert found("mail john at example.com now") == found("mail john at example.com now, polka dot dress")


def test_pre_check_lets_all_through():
    """What the rules find with the pre-check out of the way, they find with it."""
    rng = random.Random(4)
    parts = ["john", "example", "com", "org", "192", "10", "1", "7", "one", "two", "nine", "oh", "plus", "at", "dot", "@", ".", "(at)", "[dot]", "-", "5551234567"]
    n = 0
    for _ in range(60_000):
        text = "".join(rng.choice(parts) + rng.choice(["", " ", "_", " ", "."]) for _ in range(rng.randrange(4, 14)))
        # a folded sign at the end opens the gate and joins nothing
        opened = pii.disguised_spans(text + ";\u2060")
        n += bool(opened)
        assert opened == pii.disguised_spans(text), text
    assert n > 300


@pytest.mark.parametrize("text", ["he was at home dot and then", "look at the site. Then go", "one at a time.", "at 5.30 we left", "two at a time, one dot"])
def test_clean_text_stays(text):
    assert pii.spans(text) == []


def test_long_s_in_a_digit_word():
    assert ("phone", "plus ſeven one two three four five ſix one two") in found("call plus ſeven one two three four five ſix one two now")


def test_other_languages():
    for said in ("jan punkt doe ät beispiel punkt de", "marie point curie arobase exemple point fr", "ana arroba ejemplo punto es", "jan (klammeraffe) beispiel (punkt) de"):
        text = f"a b {said}, c"
        assert [(k, text[a:b]) for k, a, b, base in pii.spans(text) if not base] == [("email", said)], said
    for said in ("eins neun zwei punkt eins sechs acht punkt null punkt eins", "un neuf deux point un six huit point zéro point un"):
        assert [(k, base) for k, _, _, base in pii.spans(f"x, {said}.")] == [("ip", False)], said
    assert not pii.spans("le point un deux et un point de vue, dos o tres puntos, der Punkt eins und zwei")


def test_many_spans_of_both_kinds_take_linear_time():
    import time

    def seconds(n):
        text = "a@b.example c at d dot example " * n
        began = time.process_time()
        found = pii.spans(text)
        assert sum(base for *_, base in found) == n and sum(not base for *_, base in found) == n
        return time.process_time() - began

    seconds(100)
    assert seconds(8000) < 12 * max(seconds(2000), 0.02)
