"""Preference-personalised keyword search over relational data, built on Spark DataFrames."""
