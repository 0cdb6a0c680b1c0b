"""Spark-native engine for workloads of regular path queries with materialized views."""
