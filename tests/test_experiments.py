"""The experiment workloads move the way they should."""

from tilegraph import experiments as ex

SF = "/root/testdata/sf0.001"


def rows(spark, name):
    return list(ex.WORKLOADS[name](spark, SF))


def test_the_curve_misses_least_and_overlaps_most(spark):
    r = {x["walk"]: x for x in rows(spark, "walks")}
    assert all(r["hilbert"]["miss_rate"] < r[w]["miss_rate"] and r["hilbert"]["overlap"] > r[w]["overlap"] for w in ("row", "column", "z"))
    assert r["hilbert"]["mirrors"] < min(r["row"]["mirrors"], r["column"]["mirrors"])


def test_more_parts_are_smaller_and_send_more(spark):
    one, formula, ten = rows(spark, "splits")
    assert one["largest_part_edges"] > formula["largest_part_edges"] > ten["largest_part_edges"]
    assert one["partial_rows"] < formula["partial_rows"] < ten["partial_rows"]


def test_stripes_burst_less_and_locks_spread(spark):
    stripes, ranges, *locks = rows(spark, "ownership")
    assert stripes["largest_burst"] < ranges["largest_burst"] and stripes["imbalance"] < ranges["imbalance"]
    assert [x["most_updates"] for x in locks] == sorted((x["most_updates"] for x in locks), reverse=True)


def test_split_and_merged_updates_ship_what_they_should(spark):
    r = {x["update"]: x["shuffle_bytes_per_step"] for x in rows(spark, "updates")}
    assert abs(r["hashed_owners"] - r["no_local_merge"]) < 0.05 * r["hashed_owners"]  # map tasks merge by target anyway
    assert r["salted_merge"] > r["hashed_owners"] and r["striped_owners"] > r["hashed_owners"]


def test_selective_search_reads_less(spark):
    *steps, whole = rows(spark, "selective")
    assert whole["saved"] > 0 and all(x["rows"] <= x["rows_without"] and x["active_tiles"] <= x["tiles"] for x in steps)


def test_tiles_are_smaller_than_plain_lists_and_resumed_runs_agree(spark):
    assert all(x["saved"] > 0 for x in rows(spark, "conversion"))
    assert rows(spark, "recovery")[0]["resumed_differs_by"] == 0
