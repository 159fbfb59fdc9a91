"""votemine.plans"""
