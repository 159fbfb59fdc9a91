"""votemine.streaming"""
