"""Negotiated association-rule mining over data split across many sites, on Spark."""
