"""cadence: exact mining of regularly recurring itemsets, Spark-first."""

__version__ = "0.1.0"
