"""votemine.operators"""
