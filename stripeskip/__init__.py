"""Stripe-skipping secondary indexes for immutable columnar tables, on Spark."""
