"""Adaptive sampling estimates of AVG, MAX, MIN and SUM over sources reached by queries only."""
