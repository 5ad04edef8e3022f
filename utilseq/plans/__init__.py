"""Whole mining plans and the measures used to compare them."""
