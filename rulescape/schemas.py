"""Schemas of the derived tables, as DDL."""

BASKETS = "period_id int, txn_id string, item string"
TXN = "period_id int, txn_id string, items array<string>"
PERIODS = "period_id int, start timestamp, end timestamp, n_txn bigint"
ITEMSETS = "period_id int, itemset array<string>, k int, cnt bigint"
RULES = (
    "period_id int, rule_key string, antecedent array<string>, consequent array<string>, "
    "z_cnt bigint, x_cnt bigint, n bigint, support double, confidence double"
)
LOCATIONS = "period_id int, support double, confidence double, n_rules bigint"
REGIONS = "period_id int, cut_s double, cut_c double, lowers array<struct<s:double,c:double>>, n_own bigint, is_location boolean"
EDGES = "period_id int, src_s double, src_c double, dst_s double, dst_c double, axis string"
GRID = "period_id int, gx int, gy int, cut_s double, cut_c double"
SHARDS = "period_id int, cut_s double, cut_c double, item string, side string, rule_key string"
ARCHIVE = "rule_key string, segment_id int, param string, bits bigint, vals array<double>"
ANSWERS = (
    "rule_key string, period_id int, support double, confidence double, valid boolean, "
    "coverage double, stability double, sd_support double, sd_confidence double"
)
DIFFERENCES = "rule_key string, period_id int, side string, support double, confidence double"
