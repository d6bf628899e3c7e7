"""geosyn.operators"""
