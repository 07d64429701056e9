"""closegroups.sources"""
