"""geosyn.sources"""
