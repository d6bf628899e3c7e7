"""geosyn.plans"""
