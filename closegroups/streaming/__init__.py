"""closegroups.streaming"""
