"""votemine.sources"""
