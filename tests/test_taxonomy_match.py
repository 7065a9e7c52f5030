from audience.operators import taxonomy


def test_edits_in_the_first_letters(spark):
    left, right = ["Colour", "ab", "Travel", "x", "Sport"], ["Kolour", "b", "ravel", "olor", "Transport", "Sprot", "xTravels", ""]
    frame = lambda names: spark.createDataFrame([(n, n, 1) for n in names], "category_id string, category_name string, provider_user_id int")
    got = {(r.left_id, r.right_id) for r in taxonomy.match(frame(left), frame(right)).collect()}
    assert got == {("Colour", "Kolour"), ("Colour", "olor"), ("ab", "b"), ("ab", ""), ("x", "b"), ("x", ""), ("Travel", "ravel"), ("Travel", "xTravels"), ("Sport", "Sprot")}
