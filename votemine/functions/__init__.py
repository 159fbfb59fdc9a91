"""votemine.functions"""
