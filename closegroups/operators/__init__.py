"""closegroups.operators"""
