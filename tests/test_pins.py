"""Expected values of FIXTURES.md on the 1% tables: columns, derived keys, and the pair of tables under each cost."""

import pytest

from evencut.operators import bounds, costs, measures, pair
from evencut.plans.queries import COLUMNS

SF = "/root/testdata/sf0.01"
#: Column, k, guarantee, bound, number of keys, first key as text, share of rows in single-key parts.
PINS = [
    ("partkey", 7, 7500, 7485, 7, "247", 0.0037), ("suppkey", 7, 7500, 7214, 7, "12", 0.0716), ("quantity", 7, 7500, 7156, 7, "6.0", 0.1417), ("shipdate", 7, 7500, 7488, 7, "1995-11-06", 0.0032),
    ("linenumber", 7, 7500, 0, 7, "1", 1.0), ("returnflag", 7, 7500, 0, 3, "A", 1.0), ("totalprice", 7, 1875, 1875, 7, "63812.97", 0.0005), ("priority", 7, 1875, 0, 5, "1-URGENT", 1.0), ("brand", 7, 250, 222, 7, "Brand#12", 0.301),
    ("user", 7, 1250, 1226, 7, "17", 0.0477), ("value", 7, 1250, 1249, 7, "6.6", 0.0015), ("lang", 7, 125, 0, 4, "de", 1.0), ("nchars", 7, 125, 125, 7, "521", 0.009), ("role", 7, 67, 0, 3, "assistant", 1.0), ("turn", 7, 67, 19, 7, "0", 0.9646),
    ("quality", 7, 49, 0, 2, "0", 1.0), ("embedding_label", 7, 62, 49, 7, "0", 0.722), ("w1", 7, 7500, 7463, 7, "123", 0.0072), ("w1", 63, 937, 909, 63, "15", 0.0663), ("w3", 7, 7500, 4279, 7, "0", 0.5014), ("w3", 63, 937, 469, 63, "0", 0.5163),
    ("w4", 7, 1875, 1875, 7, "125", 0.007), ("w4", 63, 234, 225, 62, "15", 0.062), ("w5", 7, 1875, 1874, 7, "16", 0.01), ("w5", 63, 234, 219, 63, "0", 0.1283), ("w6", 7, 1875, 1848, 7, "1", 0.0375), ("w6", 63, 234, 144, 63, "0", 0.5408),
    ("w7", 7, 1250, 1248, 7, "152", 0.0072), ("w7", 63, 156, 152, 63, "43", 0.0652),
]


@pytest.mark.parametrize(("name", "k", "guarantee", "bound", "m", "first", "mass"), PINS)
def test_columns(spark, name, k, guarantee, bound, m, first, mass):
    one = COLUMNS[name].best(spark, SF, k)
    assert (bounds.guarantee(one.n, k), one.bound, one.m) == (guarantee, bound, m)
    assert str(one.keys[0]).startswith(first) and round(measures.equality_mass(one), 4) == mass


@pytest.mark.parametrize(
    ("cost", "optimum", "keys", "left", "right"),
    [
        ("total", 3108, (40, 81, 123, 258, 566, 884, 1187), 11864, 14862), ("hash_join", 3500, (35, 72, 109, 147, 448, 799, 1151), 15592, 17144), ("largest", 2751, (41, 83, 126, 398, 675, 955, 1226), 10000, 13721),
        ("left_only", 1873, (190, 371, 562, 753, 941, 1125, 1313), 1873, 13721), ("right_only", 1226, (17, 36, 55, 74, 93, 113, 132), 10000, 1226), ("product", 276955, (19, 41, 63, 84, 106, 128, 152), 18640000, 15655661),
    ],
)
def test_pair_costs(spark, cost, optimum, keys, left, right):
    a, b = COLUMNS["custkey"].frame(spark, SF), COLUMNS["user"].frame(spark, SF)
    both = pair.optimal_pair_splitters(a, "key", b, "key", 7, costs.NAMED[cost]())
    assert (both.bound, both.keys) == (optimum, keys)
    for df, want in ((a, left), (b, right)):
        assert pair.counted(a, "key", b, "key", pair.single_side_splitters(df, "key", 7), costs.NAMED[cost]()).bound == want
