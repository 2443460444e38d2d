import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from mfilter.codec import packed
from mfilter.codec.string_array import Bits, CounterArray, ScannedCounters, SlackArray, StringArray
from mfilter.functions import codes


def test_elias_lengths_of_shifted_counters():
    assert [len(codes.encode_elias(c + 1)) for c in (0, 1, 2, 3, 7, 15, 100)] == [1, 4, 4, 5, 8, 9, 11]


def test_steps_lengths_and_averages_on_a_half_empty_filter():
    assert [len(codes.encode_steps(c, (0, 0))) for c in (0, 1, 5)] == [1, 2, 7]
    assert sum(len(codes.encode_steps(c, (0, 0))) for c in (0, 1)) / 2 == 1.5
    assert sum(len(codes.encode_elias(c + 1)) for c in (0, 1)) / 2 == 2.5


@given(st.lists(st.integers(0, 5000), min_size=1, max_size=60))
def test_codes_can_be_read_back(counters):
    for encode, decode in (
        (lambda c: codes.encode_elias(c + 1), lambda b, at: (lambda v: (v[0] - 1, v[1]))(codes.decode_elias(b, at))),
        *[((lambda c, w=w: codes.encode_steps(c, w)), (lambda b, at, w=w: codes.decode_steps(b, w, at))) for w in codes.STEPS.values()],
    ):
        text, at = "".join(map(encode, counters)), 0
        for c in counters:
            got, at = decode(text, at)
            assert got == c
        assert at == len(text)
        scanned = ScannedCounters(counters, encode, decode)
        assert [scanned.count(i) for i in range(len(counters))] == counters


def test_expressions_equal_the_python_codes(spark):
    df = spark.range(0, 3000).withColumnRenamed("id", "c")
    cols = [codes.elias(F.col("c") + 1).alias("e"), codes.elias_length(F.col("c") + 1).alias("el")]
    cols += [x for n, w in codes.STEPS.items() for x in (codes.steps(F.col("c"), w).alias(n), codes.steps_length(F.col("c"), w).alias(n + "_l"))]
    for r in df.select("c", *cols).collect():
        assert r["e"] == codes.encode_elias(r["c"] + 1) and r["el"] == len(r["e"])
        for n, w in codes.STEPS.items():
            assert r[n] == codes.encode_steps(r["c"], w) and r[n + "_l"] == len(r[n])


@given(st.lists(st.text("01", max_size=12), min_size=1, max_size=200), st.sampled_from([(2, "table"), (2, "scan"), (1, "scan")]))
def test_string_array_gives_every_string(strings, form):
    a = StringArray(strings, levels=form[0], leaf=form[1])
    assert [a.get(i) for i in range(len(strings))] == strings


def test_string_array_with_very_long_strings_uses_every_component():
    strings = ["1" * n for n in [0, 3, 5000, 1, 1, 2] * 30 + [1] * 300 + [60] * 40]
    a = StringArray(strings)
    assert [a.get(i) for i in range(len(strings))] == strings
    sizes = a.index.bits()
    assert all(sizes[k] > 0 for k in sizes)


@given(st.lists(st.integers(0, 10**6), min_size=1, max_size=300))
def test_counters_survive_packing(counters):
    a = CounterArray(counters)
    again = Bits.unpack(a.data.pack(), len(a.data))
    assert again.text == a.data.text and [a.count(i) for i in range(len(counters))] == counters


@pytest.mark.parametrize("eps", [0.1, 0.25, 0.5, 1.0])
def test_pushes_to_slack_are_short(eps):
    import random

    rng = random.Random(3)
    true = [rng.randint(0, 30) for _ in range(4000)]
    a = SlackArray(true, eps)
    for _ in range(3000):
        i = rng.randrange(len(true))
        a.add(i)
        true[i] += 1
    assert a.counts() == true and a.refreshes >= 1
    assert sum(a.pushes) / max(1, len(a.pushes)) <= 2 / eps


def test_deletions_lead_to_a_rebuild_that_takes_room_back():
    a = SlackArray([255] * 400, 0.5)
    before = a.bits()
    for i in range(400):
        a.add(i, -255)
    assert a.counts() == [0] * 400 and a.refreshes > 1 and a.bits() < before / 3
    a.add(0, -5)
    assert a.count(0) == 0


@given(st.lists(st.one_of(st.just(0), st.integers(0, 2**62)), min_size=1, max_size=400))
def test_stored_blocks_give_every_counter(counters):
    block = packed.Block(*packed.encode(counters))
    assert block.all() == counters and [block.count(i) for i in range(len(counters))] == counters
    with pytest.raises(IndexError):
        block.count(len(counters))


def test_prefix_codes_are_free_of_prefixes():
    lengths = [1] * 500 + [5] * 90 + [6] * 200 + [7] * 30 + [12]
    codes_ = [format(c, "b").zfill(n) for c, n in packed.prefix_codes(packed.code_lengths(lengths)).values()]
    assert not any(a != b and b.startswith(a) for a in codes_ for b in codes_) and len(set(codes_)) == 5
