"""splitjoin: parallel equi-joins, their cost ledgers and workloads, written for Spark DataFrames."""
