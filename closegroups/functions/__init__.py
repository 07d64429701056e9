"""closegroups.functions"""
