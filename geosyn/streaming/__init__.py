"""geosyn.streaming"""
