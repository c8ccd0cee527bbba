"""Cleaning, matching, clustering, labelling and n-gram operators."""
