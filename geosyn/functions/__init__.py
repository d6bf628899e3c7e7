"""geosyn.functions"""
