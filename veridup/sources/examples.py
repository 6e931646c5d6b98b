"""Small worked databases, as literals."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..model import DirtyDatabase, DirtyRelation, ForeignKey


def cards(spark: SparkSession) -> DirtyDatabase:
    """Loyalty cards and their customers: card 111 belongs to a customer of income above 100,000 with probability 0.6."""
    card = spark.createDataFrame([("111", "c1", 0.4), ("111", "c2", 0.6)], "card_eid string, cust_eid string, prob double")
    customer = spark.createDataFrame([("c1", "John", 120, 0.9), ("c1", "John", 80, 0.1), ("c2", "Mary", 140, 0.4), ("c2", "Marion", 40, 0.6)], "eid string, name string, income int, prob double")
    return DirtyDatabase.of(DirtyRelation("card", card, ("card_eid",), fks=(ForeignKey(("cust_eid",), "customer"),)), DirtyRelation("customer", customer, ("eid",)))


def orders(spark: SparkSession) -> DirtyDatabase:
    """Orders and customers with two choices each in three entities: eight worlds."""
    order = spark.createDataFrame([("t1", "o1", "11", "m1", "c1", 3, 1.0), ("t2", "o2", "12", "m2", "c1", 2, 0.5), ("t3", "o2", "13", "m3", "c2", 5, 0.5)], "rid string, eid string, orderid string, custfk string, cust_eid string, quantity int, prob double")
    customer = spark.createDataFrame([("t4", "c1", "m1", "John", 20, 0.7), ("t5", "c1", "m2", "John", 30, 0.3), ("t6", "c2", "m3", "Mary", 27, 0.2), ("t7", "c2", "m4", "Marion", 5, 0.8)], "rid string, eid string, custid string, name string, balance int, prob double")
    return DirtyDatabase.of(DirtyRelation("orders", order, ("eid",), fks=(ForeignKey(("cust_eid",), "customer"),)), DirtyRelation("customer", customer, ("eid",)))


def people(spark: SparkSession) -> DataFrame:
    """Six rows of three entities over four categorical attributes."""
    rows = [
        ("t1", "c1", "Mary", "building", "USA", "Jones Ave"), ("t2", "c1", "Mary", "banking", "USA", "Jones Ave"), ("t3", "c1", "Marion", "banking", "USA", "Jones ave"),
        ("t4", "c2", "John", "building", "America", "Arrow"), ("t5", "c2", "John S.", "building", "USA", "Arrow"), ("t6", "c3", "John", "banking", "Canada", "Baldwin"),
    ]
    return spark.createDataFrame(rows, "rid string, eid string, name string, mktsegmt string, nation string, address string")
