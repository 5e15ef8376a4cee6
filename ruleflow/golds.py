"""Rows that queries over fixed programs and generated data must give, whatever the tables; what SQL can't compute is stated here once."""

from __future__ import annotations

# Column names and rows.
GOLD: dict[str, tuple[str, list[tuple]]] = {
    "program_sizes": (
        "method, rules, hypotheses, predicates",
        [
            ("demand_focus", 11, 30, 8),
            ("demand_subsuming", 18, 55, 7),
            ("demand_variant", 18, 50, 7),
            ("fixpoint", 4, 9, 5),
            ("magic", 18, 50, 8),
            ("magic_supplementary", 26, 46, 16),
            ("naive", 4, 9, 5),
            ("tabled_focus", 11, 30, 8),
            ("tabled_subsuming", 26, 85, 8),
            ("tabled_variant", 18, 50, 8),
        ],
    ),
    "cost_table": (
        "program, query, mode, time, space",
        [
            ("kin", "bb", "subsuming", "#fam*universe*universe + universe*universe", "universe*universe"),
            ("kin", "bb", "variant", "#fam*universe*universe + universe*universe", "universe*universe"),
            ("kin", "bf", "subsuming", "#fam*universe*universe + #fam.2/1*#fam.2 + #kin.2/1*#fam*#fam.2 + universe*universe", "#kin.2/1*#fam.2 + universe*universe"),
            ("kin", "bf", "variant", "#fam*universe*universe + #fam.2/1*#fam.2 + #kin.2/1*#fam*#fam.2 + universe*universe", "#kin.2/1*#fam.2 + universe*universe"),
            ("kin", "fb", "subsuming", "#fam*universe*universe + #fam.1/2 + #fam.2/1*universe + #kin.2/1*#fam + #kin.2/1*#fam*universe + universe*universe", "#kin.1/2 + #kin.2/1*universe + universe*universe"),
            ("kin", "fb", "variant", "#fam*universe*universe + #fam.1/2 + #fam.2/1*universe + #kin.2/1*#fam + #kin.2/1*#fam*universe + universe*universe", "#kin.1/2 + #kin.2/1*universe + universe*universe"),
            ("kin", "ff", "subsuming", "#fam + #kin.2/1*#kin.2/1*#fam", "#kin"),
            ("kin", "ff", "variant", "#fam + #fam*universe*universe + #fam.2/1*universe + #kin.2/1*#fam*universe + #kin.2/1*#kin.2/1*#fam + universe*universe", "#kin + #kin.2/1*universe + universe*universe"),
            ("points_to", "bb", "subsuming", "#address_of.2/1*universe + #copy.2/1*#pt.2/1*universe + #copy.2/1*universe*universe + #load.2/1*#pt.2/1*#pt.2/1*universe + #load.2/1*#pt.2/1*universe*universe + #pt.2/1*#store*universe + #store*universe*universe + universe*universe", "#pt.2/1*universe + universe*universe"),
            ("points_to", "bb", "variant", "#address_of.2/1*universe + #copy.2/1*#pt.2/1*universe + #copy.2/1*universe*universe + #load.2/1*#pt.2/1*#pt.2/1*universe + #load.2/1*#pt.2/1*universe*universe + #pt.2/1*#store*universe + #store*universe*universe + universe*universe", "#pt.2/1*universe + universe*universe"),
            ("points_to", "bf", "subsuming", "#address_of.2/1*universe + #copy.2/1*#pt.2/1*universe + #copy.2/1*universe*universe + #load.2/1*#pt.2/1*#pt.2/1*universe + #load.2/1*#pt.2/1*universe*universe + #pt.2/1*#store*universe + #store*universe*universe + universe*universe", "#pt.2/1*universe + universe*universe"),
            ("points_to", "bf", "variant", "#address_of.2/1*universe + #copy.2/1*#pt.2/1*universe + #copy.2/1*universe*universe + #load.2/1*#pt.2/1*#pt.2/1*universe + #load.2/1*#pt.2/1*universe*universe + #pt.2/1*#store*universe + #store*universe*universe + universe*universe", "#pt.2/1*universe + universe*universe"),
            ("points_to", "fb", "subsuming", "#address_of.1/2 + #address_of.2/1*universe + #copy + #copy.2/1*#pt.2/1*universe + #copy.2/1*universe*universe + #load.2/1*#pt.2/1*#pt.2/1*universe + #load.2/1*#pt.2/1*universe*universe + #pt.2/1*#load + #pt.2/1*#store + #pt.2/1*#store*universe + #store*universe*universe + universe*universe", "#pt.1/2 + #pt.2/1*universe + universe*universe"),
            ("points_to", "fb", "variant", "#address_of.1/2 + #address_of.2/1*universe + #copy + #copy.2/1*#pt.2/1*universe + #copy.2/1*universe*universe + #load.2/1*#pt.2/1*#pt.2/1*universe + #load.2/1*#pt.2/1*universe*universe + #pt.2/1*#load + #pt.2/1*#store + #pt.2/1*#store*universe + #store*universe*universe + universe*universe", "#pt.1/2 + #pt.2/1*universe + universe*universe"),
            ("points_to", "ff", "subsuming", "#address_of + #pt.2/1*#copy + #pt.2/1*#pt.2/1*#load + #pt.2/1*#pt.2/1*#store", "#pt"),
            ("points_to", "ff", "variant", "#address_of + #address_of.2/1*universe + #copy.2/1*#pt.2/1*universe + #copy.2/1*universe*universe + #load.2/1*#pt.2/1*#pt.2/1*universe + #load.2/1*#pt.2/1*universe*universe + #pt.2/1*#copy + #pt.2/1*#pt.2/1*#load + #pt.2/1*#pt.2/1*#store + #pt.2/1*#store*universe + #store*universe*universe + universe*universe", "#pt + #pt.2/1*universe + universe*universe"),
        ],
    ),
    "patterns_schedules": (
        "program, schedule, patterns",
        [
            ("kin", "batched", "ff"),
            ("kin", "depth_first", "ff"),
            ("kin", "local", "ff"),
            ("points_to", "batched", "ff"),
            ("points_to", "depth_first", "ff"),
            ("points_to", "local", "ff"),
        ],
    ),
    "covered_subqueries": (
        "program, rule, hypothesis",
        [
            ("kin", 1, 2),
            ("kin", 1, 3),
            ("points_to", 3, 2),
            ("points_to", 3, 3),
        ],
    ),
    "criteria_compared": (
        "criterion, answers",
        [
            ("literal", 0),
            ("sound", 2),
        ],
    ),
    "figure_kin_free": (
        "facts, method, answers, firings, returns, space_units",
        [
            (8, "demand_subsuming", 8, 24, 0, 33),
            (8, "demand_variant", 8, 204, 0, 119),
            (8, "tabled_subsuming", 8, 24, 72, 8),
            (8, "tabled_variant", 8, 204, 480, 24),
            (16, "demand_subsuming", 16, 64, 0, 65),
            (16, "demand_variant", 16, 696, 0, 331),
            (16, "tabled_subsuming", 16, 64, 168, 16),
            (16, "tabled_variant", 16, 696, 1760, 48),
            (32, "demand_subsuming", 32, 144, 0, 129),
            (32, "demand_variant", 32, 2352, 0, 1043),
            (32, "tabled_subsuming", 32, 144, 360, 32),
            (32, "tabled_variant", 32, 2352, 6336, 96),
            (64, "demand_subsuming", 64, 304, 0, 257),
            (64, "demand_variant", 64, 8352, 0, 3619),
            (64, "tabled_subsuming", 64, 304, 744, 64),
            (64, "tabled_variant", 64, 8352, 23552, 192),
        ],
    ),
    "figure_points_bound": (
        "facts, method, answers, firings, returns, space_units",
        [
            (36, "demand_focus", 3, 288, 0, 99),
            (36, "demand_subsuming", 3, 279, 0, 93),
            (36, "tabled_focus", 3, 288, 672, 12),
            (36, "tabled_subsuming", 3, 279, 783, 9),
            (72, "demand_focus", 6, 1734, 0, 252),
            (72, "demand_subsuming", 6, 1884, 0, 246),
            (72, "tabled_focus", 6, 1734, 3708, 42),
            (72, "tabled_subsuming", 6, 1950, 4736, 38),
            (144, "demand_focus", 12, 11964, 0, 720),
            (144, "demand_subsuming", 12, 13239, 0, 720),
            (144, "tabled_focus", 12, 11964, 23760, 156),
            (144, "tabled_subsuming", 12, 13950, 30869, 152),
            (288, "demand_focus", 24, 89016, 0, 2304),
            (288, "demand_subsuming", 24, 95343, 0, 2316),
            (288, "tabled_focus", 24, 89016, 174240, 600),
            (288, "tabled_subsuming", 24, 99294, 209135, 596),
        ],
    ),
    "predicted_over_counted": (
        "facts, mode, time_permille, space_permille",
        [
            (16, "subsuming", 1250, 246),
            (16, "variant", 3046, 411),
            (32, "subsuming", 1111, 248),
            (32, "variant", 5119, 376),
            (64, "subsuming", 1053, 249),
            (64, "variant", 9564, 356),
        ],
    ),
}


def values(name: str) -> str:
    """The rows as SQL."""
    names, rows = GOLD[name]
    cell = lambda v: "'" + v + "'" if isinstance(v, str) else f"{v}::BIGINT"
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(cell, r)) + ')' for r in rows)}) t({names})"
