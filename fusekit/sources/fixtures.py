"""Derived sources with known truth, as SQL that Spark and DuckDB both read."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from fusekit.session import table

#: Name -> SQL; {x} refers to another derived source or to a base table.
SQL = {
    "person": """SELECT c_custkey, c_nationkey, c_acctbal, c_mktsegment,
  translate(substr(md5(cast(c_custkey AS varchar(20))),1,6),'0123456789abcdef','aeioulmnrstbdkpv') AS given,
  translate(substr(md5(cast(c_custkey AS varchar(20))),7,8),'0123456789abcdef','aeioulmnrstbdkpv') AS family FROM {customer}""",
    "crm_a": """SELECT c_custkey AS a_id, concat(given,' ',family) AS name, c_nationkey AS nation, c_acctbal AS balance,
  CASE WHEN c_custkey % 6 = 0 THEN NULL ELSE c_mktsegment END AS segment FROM {person} WHERE c_custkey % 10 <> 9""",
    "crm_b": """SELECT c_custkey + 1000000 AS rec_no,
  CASE WHEN c_custkey % 7 = 0 THEN concat(substr(given,1,2),'x',substr(given,4),' ',family) ELSE concat(given,' ',family) END AS client,
  CASE WHEN c_custkey % 5 = 0 THEN NULL ELSE c_mktsegment END AS industry,
  CASE WHEN c_custkey % 11 = 0 THEN c_acctbal + 100 ELSE c_acctbal END AS saldo, c_nationkey AS country_code FROM {person} WHERE c_custkey % 10 >= 2
  UNION ALL SELECT c_custkey + 2000000, concat(given,' ',substr(family,1,7)), c_mktsegment, c_acctbal, cast(NULL AS int) FROM {person} WHERE c_custkey % 13 = 0 AND c_custkey % 10 >= 2""",
    "crm_c": "SELECT c_custkey + 5000000 AS cid, given AS first_name, family AS last_name, c_mktsegment AS sector FROM {person} WHERE c_custkey % 4 = 0",
    "a_orders": "SELECT o_orderkey AS o_id, o_custkey AS a_ref, o_orderdate AS placed_on, o_totalprice AS amount, o_orderstatus AS state FROM {orders} WHERE o_custkey % 10 <> 9 AND o_orderkey % 6 <> 0",
    "b_purchases": """SELECT o_orderkey + 7000000 AS p_no, o_custkey + 1000000 AS client_ref, o_orderpriority AS urgency,
  o_totalprice + (CASE WHEN o_orderkey % 9 = 0 THEN 12.5 ELSE 0.0 END) AS total, o_orderdate AS bought FROM {orders} WHERE o_custkey % 10 >= 2 AND o_orderkey % 6 <> 1""",
    "addr": "SELECT concat(given,' ',family) AS person_name, concat(cast(c_custkey % 97 AS varchar(20)),' ',family,' road') AS street, c_nationkey AS land FROM {person}",
    "shop_x": "SELECT p_partkey AS sku, p_name AS title, p_brand AS brand, p_size AS size_no, p_retailprice AS price FROM {part} WHERE p_partkey % 8 <> 7",
    "shop_y": """SELECT p_partkey AS item_no, CASE WHEN p_partkey % 9 = 0 THEN upper(p_name) ELSE p_name END AS label, p_brand AS maker,
  p_retailprice + ((p_partkey % 5) - 2) * 9.25 AS cost, CASE WHEN p_partkey % 4 = 0 THEN NULL ELSE p_size END AS dim FROM {part} WHERE p_partkey % 8 <> 0""",
    "truth_pairs": "SELECT a_id, rec_no FROM {crm_a} JOIN {crm_b} ON a_id = rec_no % 1000000",
    "integrated": """SELECT concat('crm_a:', cast(a_id AS varchar(20))) AS tuple_id, 'crm_a' AS source_id, 0 AS source_ord, a_id AS ref, name, nation, balance, segment FROM {crm_a}
  UNION ALL SELECT concat('crm_b:', cast(rec_no AS varchar(20))), 'crm_b', 1, rec_no, client, country_code, saldo, industry FROM {crm_b}""",
}
_REF = re.compile(r"\{(\w+)\}")


def source(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A derived source or a base table as a lazy DataFrame; no view is registered."""
    if name not in SQL:
        return table(spark, sf_dir, name)
    return spark.sql(SQL[name], **{ref: source(spark, sf_dir, ref) for ref in set(_REF.findall(SQL[name]))})


def ctes(*names: str) -> str:
    """The derived sources as common table expressions of DuckDB SQL, in the order in which they depend."""
    found: dict[str, str] = {}

    def add(name: str) -> None:
        if name in SQL and name not in found:
            for ref in _REF.findall(SQL[name]):
                add(ref)
            found[name] = _REF.sub(r"\1", SQL[name])

    for name in names:
        add(name)
    return ",\n".join(f"{k} AS ({v})" for k, v in found.items())
