"""rangesieve.plans"""
