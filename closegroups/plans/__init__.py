"""closegroups.plans"""
